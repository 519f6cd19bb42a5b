"""Graphs as DataFrames: plain link graphs and graphs compressed by relay nodes.

Relay ids are negative longs, -(phase * 2^40 + number), so that ``id < 0`` tells relays without a join.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import materialize

PHASE = 1 << 40


@dataclass
class LinkGraph:
    """A directed graph without loops and parallel edges: edges (src, dst), nodes (id[, ext])."""

    edges: DataFrame
    nodes: DataFrame
    layouts: dict = field(default_factory=dict, repr=False, compare=False)

    @staticmethod
    def of(edges: DataFrame, nodes: DataFrame | None = None) -> LinkGraph:
        """Clean ``edges`` (null ends, loops and duplicates go) and write both tables once.

        Nodes are the edges' end points and the rows of ``nodes``, if given (isolated nodes among them).
        """
        e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
        if e.filter("src < 0 or dst < 0").limit(1).count():
            raise ValueError("negative ids are kept for relay nodes")
        e = materialize(e.filter("src is not null and dst is not null and src <> dst").distinct(), "edges")
        ends = e.select(F.col("src").alias("id")).unionByName(e.select(F.col("dst").alias("id")))
        if nodes is not None:
            known = nodes.select(F.col("id").cast("long").alias("id"), *[c for c in ("ext",) if c in nodes.columns])
            ids = ends.unionByName(known.select("id")).filter("id is not null").distinct()
            ends = ids.join(known.dropDuplicates(["id"]), "id", "left") if "ext" in known.columns else ids
        return LinkGraph(e, materialize(ends.distinct(), "nodes"))

    def transpose(self) -> LinkGraph:
        return LinkGraph(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), self.nodes)

    def induced(self, keep: DataFrame) -> LinkGraph:
        """The subgraph on the ids of ``keep``."""
        ids = keep.select("id").distinct()
        e = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return LinkGraph(materialize(e.select("src", "dst"), "edges"), materialize(self.nodes.join(ids, "id", "left_semi"), "nodes"))

    def degrees(self) -> DataFrame:
        """(id, outdeg, indeg) for every node."""
        ends = self.edges.select(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(self.edges.select(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))
        d = ends.groupBy("id").agg(F.sum("o").alias("outdeg"), F.sum("i").alias("indeg"))
        return self.nodes.select("id").join(d, "id", "left").select("id", F.coalesce("outdeg", F.lit(0)).alias("outdeg"), F.coalesce("indeg", F.lit(0)).alias("indeg"))

    def is_symmetric(self) -> bool:
        return self.edges.join(self.transpose().edges, ["src", "dst"], "left_anti").limit(1).count() == 0


@dataclass
class GroupGraph(LinkGraph):
    """A link graph most of whose links follow from groups: the pairs of a group are not written.

    members: (grp, side, id, at, size, first), each node in one group at most. Side 'b': the group's nodes all link to each
    other; ``at`` is the place in the group, from 0, ``size`` the group's size and ``first`` a number of the group's. Sides 's' and 't': each source links
    to each target. rest: all other links.
    star: the same graph with relays for the groups' pairs, one on each path; sides: (vid, phase, side, id) of these.
    ``edges`` is computed anew wherever it is read.
    """

    members: DataFrame | None = None
    rest: DataFrame | None = None
    star: DataFrame | None = None
    sides: DataFrame | None = None
    links: int = 0
    star_links: int = 0
    relays: int = 0

    def hubs(self) -> DataFrame:
        """(src, dst): the links with one hub (a negative id) for each group. A way over it may lead a node to itself."""
        hub = (-F.col("first") - 1).alias
        into = self.members.filter("side <> 't'").select(F.col("id").alias("src"), hub("dst"))
        return self.rest.unionByName(into).unionByName(self.members.filter("side <> 's'").select(hub("src"), F.col("id").alias("dst")))

    def links_within(self, own: DataFrame) -> int:
        """How many pairs of a source and a target of one ``vid`` in ``own`` (vid, side 's' or 't', id) are links."""
        side = lambda k, name: own.filter(F.col("side") == k).select("vid", F.col("id").alias(name))
        other = self.rest.join(side("s", "src"), "src").join(side("t", "dst"), ["vid", "dst"]).count()
        at = own.withColumnRenamed("side", "end").join(self.members.select("grp", "side", "id"), "id")
        met = at.groupBy("vid", "grp").agg(F.count_if(F.expr("end = 's' and side <> 't'")).alias("s"), F.count_if(F.expr("end = 't' and side <> 's'")).alias("t"))
        loops = at.filter("side = 'b'").groupBy("vid", "id").agg(F.count_distinct("end").alias("n")).filter("n = 2").count()
        return other - loops + int(met.agg(F.sum(F.col("s") * F.col("t"))).first()[0] or 0)


@dataclass
class RelayGraph:
    """A compressed graph.

    nodes: id, is_virtual, phase, rank_out, rank_in, delta, gamma, lambda, phi (see ``compress.weights``);
    edges: src, dst, lvl_out, tgt_out (rank_out of src and dst, -1 for real nodes), lvl_in, tgt_in (rank_in of dst and
    src); bicliques: vid, phase, side ('s' or 't'), id, one row for each member; log: one dict for each phase.
    """

    nodes: DataFrame
    edges: DataFrame
    bicliques: DataFrame
    names: DataFrame
    levels_out: int
    levels_in: int
    log: list[dict] = field(default_factory=list)
    layouts: dict = field(default_factory=dict, repr=False, compare=False)

    def transpose(self) -> RelayGraph:
        """The same compression of the transposed graph: directions, ranks and path counts change places."""
        swap = {"rank_out": "rank_in", "rank_in": "rank_out", "delta": "lambda", "lambda": "delta", "gamma": "phi", "phi": "gamma"}
        n = self.nodes.select(*[F.col(c).alias(swap.get(c, c)) for c in self.nodes.columns])
        swap = {"src": "dst", "dst": "src", "lvl_out": "lvl_in", "lvl_in": "lvl_out", "tgt_out": "tgt_in", "tgt_in": "tgt_out"}
        e = self.edges.select(*[F.col(c).alias(swap.get(c, c)) for c in self.edges.columns])
        return replace(self, nodes=n.select(self.nodes.columns), edges=e.select(self.edges.columns), levels_out=self.levels_in, levels_in=self.levels_out, layouts={})

    @property
    def real(self) -> DataFrame:
        return self.nodes.filter("id >= 0")


Graph = LinkGraph | RelayGraph


def link_count(g: LinkGraph) -> int:
    return g.links if isinstance(g, GroupGraph) else g.edges.count()


def node_ids(g: Graph) -> DataFrame:
    """The original nodes' ids."""
    return (g.nodes if isinstance(g, LinkGraph) else g.real).select("id")


def degrees(g: Graph) -> DataFrame:
    """(id, outdeg, indeg) of the original graph; a compressed graph has them as its path counts."""
    if isinstance(g, LinkGraph):
        return g.degrees()
    return g.real.select("id", F.col("gamma").alias("outdeg"), F.col("phi").alias("indeg"))


def filled(ids: DataFrame, values: DataFrame, name: str = "x", zero: float | int = 0) -> DataFrame:
    """Every id with its value, or zero."""
    return ids.join(values, "id", "left").withColumn(name, F.coalesce(name, F.lit(zero)))


Predicate = Callable[[], Column]
