"""Products with the adjacency matrix, on the original or the compressed graph.

direction 'out' pushes along links (y = E^T x), 'in' against them (y = E x).  On a compressed graph real nodes push
to relays first, relays pass on level by level, and all real targets are summed at the end.  Each edge is read once,
and there is one shuffle a level and one more: relays' pending sums move along in one chain of joins, real nodes' sums
move once (three shuffles in all where ``layout.prepare`` could close the links among relays).  Where ``layout.prepare`` has bucketed the edges by their sender, no product shuffles them.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, LinkGraph, RelayGraph, filled, node_ids
from ..storage import materialize
from .layout import layout, prepare

AGGREGATES = ("sum", "min", "max", "bit_or")


def _values(x: DataFrame) -> list[str]:
    return [c for c in x.columns if c != "id"]


def _summed(parts: DataFrame, cols: list[str], agg: str) -> DataFrame:
    if agg not in AGGREGATES:
        raise ValueError(f"unknown aggregate {agg!r}")
    return parts.groupBy("id").agg(*[F.expr(f"{agg}({c}) as {c}") for c in cols])


def _sent(edges: DataFrame, x: DataFrame, cols: list[str], hint: str | None) -> DataFrame:
    """What the nodes of ``x`` send along ``edges`` (__s, __d); vectors are hashed, edges stream by without a sort."""
    return edges.join(x.hint(hint) if hint else x, F.expr("__s = id")).selectExpr("__d as id", *cols)


def spmv(g: LinkGraph, x: DataFrame, direction: str = "out", agg: str = "sum", mode: str = "push") -> DataFrame:
    """(id, values) for the nodes that get something; x is (id, any value columns)."""
    return multiply(g, x, direction, agg, mode)


def relay_spmv(c: RelayGraph, x: DataFrame, direction: str = "out", agg: str = "sum", extend: bool = False, mode: str = "push") -> DataFrame:
    """As ``spmv`` for the original graph, from the compressed one; with ``extend`` relays' values come too."""
    lay, cols = layout(c, direction), _values(x)
    hint = _hint(lay, mode)
    parts = _sent(lay.view("direct"), x, cols, hint)
    if not lay.levels:
        return _summed(parts, cols, agg)
    relays = relay_values(c, x, direction, agg, mode)
    y = _summed(parts.unionByName(_sent(lay.view("up"), relays, cols, hint)), cols, agg)
    return y.unionByName(relays) if extend else y


def relay_values(c: RelayGraph, x: DataFrame, direction: str = "out", agg: str = "sum", mode: str = "push") -> DataFrame:
    """(id, values) of all relays that ``x`` reaches: one shuffle for the first level and one for each other level."""
    lay, cols = layout(c, direction), _values(x)
    r = _summed(_sent(lay.view("down"), x, cols, _hint(lay, mode)), cols, agg)
    for level in range(lay.levels - 1):
        moved = r.join(lay.view("inner", level), F.expr("id = __s"), "left").selectExpr("coalesce(__d, id) as id", *cols)
        r = _summed(moved, cols, agg)
    return r


def _hint(lay, mode: str) -> str | None:
    """Push streams edges past a hash of the vector; pull sorts both sides by sender and merges them."""
    if mode not in ("push", "pull"):
        raise ValueError(f"unknown mode {mode!r}")
    return "merge" if mode == "pull" else "shuffle_hash" if lay.buckets else None


def multiply(g: Graph, x: DataFrame, direction: str = "out", agg: str = "sum", mode: str = "push") -> DataFrame:
    if isinstance(g, RelayGraph):
        return relay_spmv(g, x, direction, agg, mode=mode)
    lay, cols = layout(g, direction), _values(x)
    return _summed(_sent(lay.view("direct"), x, cols, _hint(lay, mode)), cols, agg)


def scaled(g: Graph, x: DataFrame, degree: DataFrame, by: str = "outdeg", direction: str = "out") -> DataFrame:
    """Product with rows divided by a degree: E^T (D^-1 x). ``degree`` is ``model.degrees``; no weight is stored."""
    cols = _values(x)
    d = degree.select("id", F.col(by).alias("__d")).filter("__d > 0")
    return multiply(g, x.join(d, "id").select("id", *[(F.col(c) / F.col("__d")).alias(c) for c in cols]), direction)


def explain_levels(c: RelayGraph, direction: str = "out", close: bool = False) -> dict[str, int]:
    """Levels and planned shuffles of one product over bucketed edges and a bucketed vector."""
    from ..plans.inspect import exchanges
    from ..storage import partitions, scope

    c = replace(c, layouts={})
    lay = prepare(c, direction, close=close)
    spark = c.edges.sparkSession
    with scope(), partitions(spark, lay.buckets):
        x = materialize(node_ids(c).withColumn("x", F.lit(1.0)).repartition(lay.buckets, "id"), "x", bucket=("id", lay.buckets))
        return {"levels": lay.levels, "shuffles": exchanges(relay_spmv(c, x, direction)), "edges_read": lay.edges}


def sparse(g: Graph, x: DataFrame, direction: str = "out", agg: str = "sum", limit: int = 1_000) -> DataFrame:
    """Product with a vector of few entries, whose cost follows its support.

    Up to ``limit`` senders are named in a filter, which prunes buckets and, as these are sorted by sender, row groups;
    so only the edges near the support are read, level by level. A larger support takes the general product.
    """
    x = x.filter(" or ".join(f"{c} <> 0" for c in _values(x))) if agg == "sum" else x
    lay, cols = prepare(g, direction), _values(x)
    ids = _few(x, limit)
    if ids is None:
        return multiply(g, x, direction, agg)
    near = lambda name, ids, level=None: lay.view(name, level).filter(F.col("__s").isin(ids))
    parts = _sent(near("direct", ids), x, cols, None)
    if lay.levels:
        r = materialize(_summed(_sent(near("down", ids), x, cols, None), cols, agg), "near")
        for level in range(lay.levels):
            ids = _few(r, limit)
            if ids is None:
                return multiply(g, x, direction, agg)
            if level == lay.levels - 1 or not ids:
                break
            r = materialize(_summed(r.join(near("inner", ids, level), F.expr("id = __s"), "left").selectExpr("coalesce(__d, id) as id", *cols), cols, agg), "near")
        parts = parts.unionByName(_sent(near("up", ids), r, cols, None))
    return _summed(parts, cols, agg)


def _few(x: DataFrame, limit: int) -> list[int] | None:
    """The ids of ``x``, or None for more than ``limit``."""
    ids = [r[0] for r in x.select("id").limit(limit + 1).collect()]
    return ids if len(ids) <= limit else None


def near_edges(g: Graph, ids: list[int], direction: str = "out") -> DataFrame:
    """(src, dst) of the original graph's links from (or, direction 'in', to) the nodes of ``ids``, read near them only."""
    lay = prepare(g, direction)
    at = lambda name, ids: lay.view(name).filter(F.col("__s").isin(ids)).selectExpr("__s as src", "__d as dst")
    out = at("direct", ids)
    if lay.levels:
        front = at("down", ids)
        hops = lay.inner.filter("src <> dst").selectExpr("src as __s", "dst as __d")
        for _ in range(lay.levels):
            here = materialize(front, "near")
            relays = _few(here.selectExpr("dst as id").distinct(), 10_000)
            if relays == []:
                break
            near = lambda e: e if relays is None else e.filter(F.col("__s").isin(relays))  # noqa: B023, E731
            out = out.unionByName(here.join(near(lay.view("up")), F.expr("dst = __s")).selectExpr("src", "__d as dst"))
            front = here.join(near(hops), F.expr("dst = __s")).selectExpr("src", "__d as dst")
            if lay.levels < 2:
                break
    return out if direction == "out" else out.selectExpr("dst as src", "src as dst")


def links_at(g: Graph, nodes: DataFrame, direction: str = "out", limit: int = 1_000) -> DataFrame:
    """(src, dst) of all links from (or to) ``nodes`` (id), written; more than ``limit`` nodes are joined."""
    from ..compress.engine import decompress

    ids = _few(nodes, limit)
    if ids is not None:
        return materialize(near_edges(g, ids, direction), "links")
    e, end = decompress(g) if isinstance(g, RelayGraph) else g.edges, "src" if direction == "out" else "dst"
    return materialize(e.join(nodes.selectExpr(f"id as {end}"), end, "left_semi").select("src", "dst"), "links")


class Operator:
    """A multiplier that algorithms use without knowing whether the graph is compressed."""

    def __init__(self, g: Graph):
        self.graph, self.ids = g, node_ids(g)

    def t(self, x: DataFrame, agg: str = "sum") -> DataFrame:
        """Push along links, E^T x."""
        return multiply(self.graph, x, "out", agg)

    def n(self, x: DataFrame, agg: str = "sum") -> DataFrame:
        """Push against links, E x."""
        return multiply(self.graph, x, "in", agg)

    def full(self, y: DataFrame, name: str = "x", zero: float | int = 0.0) -> DataFrame:
        return filled(self.ids, y, name, zero)


def as_operator(g: Graph, weights: DataFrame | None = None) -> Operator:
    """Per-edge weights aren't supported on compressed graphs: one relay edge stands for many original ones."""
    if weights is not None:
        raise ValueError("arbitrary edge weights cannot be kept by a compressed graph; scale rows or columns instead")
    return Operator(g)
