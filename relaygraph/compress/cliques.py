"""Earlier schemes: undirected cliques as stars, and blocks of targets for dense graphs."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ids import dense_index
from ..model import PHASE, GroupGraph, LinkGraph, RelayGraph
from ..storage import materialize
from .groups import met, pairs_of
from .weights import finish


def clique_candidates(g: LinkGraph, least: int = 4) -> DataFrame:
    """(h, size, id): cliques of nodes with the same closed neighbourhood; they never overlap.

    Where links follow from groups, the groups in which all nodes link to each other.
    """
    if isinstance(g, GroupGraph):
        return g.members.filter((F.col("side") == "b") & (F.col("size") >= least)).select(F.xxhash64(F.lit("g"), "first").alias("h"), "size", "id")
    hood = g.edges.groupBy("src").agg(F.bit_xor(F.xxhash64("dst")).alias("x"), F.bit_xor(F.xxhash64(F.lit(1), "dst")).alias("y"), F.count("*").alias("deg"))
    closed = hood.select(F.col("src").alias("id"), F.col("x").bitwiseXOR(F.xxhash64("src")).alias("x"), F.col("y").bitwiseXOR(F.xxhash64(F.lit(1), "src")).alias("y"), "deg")
    groups = closed.groupBy("x", "y").agg(F.count("*").alias("size"), F.min("deg").alias("deg")).filter((F.col("size") >= least) & (F.col("size") <= F.col("deg") + 1))
    return closed.drop("deg").join(groups, ["x", "y"]).select(F.xxhash64("x", "y").alias("h"), "size", "id")


def choose_vertex_disjoint(cliques: DataFrame) -> DataFrame:
    """Of (h, size, id) with overlaps: every node keeps its largest clique; cliques that lose a member shrink."""
    best = cliques.groupBy("id").agg(F.max(F.struct("size", "h")).alias("b")).select("id", "b.h")
    size = best.groupBy("h").agg(F.count("*").alias("size")).filter("size >= 4")
    return best.join(size, "h").select("h", "size", "id")


def compress_cliques(g: LinkGraph) -> tuple[DataFrame, DataFrame]:
    """(undirected edges (a, b) with a star for each clique, members (vid, id)); q (q - 1) / 2 edges become q."""
    chosen = materialize(choose_vertex_disjoint(clique_candidates(g)), "cliques")
    named = dense_index(chosen.select("h").distinct(), ["h"], "n", 1)
    member = materialize(chosen.join(named, "h").select((-(F.lit(PHASE) + F.col("n"))).alias("vid"), "id"), "members")
    edges = g.edges
    if isinstance(g, GroupGraph):  # pairs inside the groups that were chosen need not be written to be taken out again
        edges = g.rest.unionByName(pairs_of(g.members.join(member.select("id"), "id", "left_anti")))
    pairs = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    tag = lambda c: member.select(F.col("vid").alias(f"v{c}"), F.col("id").alias(c))
    inside = pairs.join(tag("a"), "a").join(tag("b"), "b").filter("va = vb").select("a", "b")
    return pairs.join(inside, ["a", "b"], "left_anti").unionByName(member.select(F.col("vid").alias("a"), F.col("id").alias("b"))), member


def expand_cliques(star: DataFrame) -> DataFrame:
    """The original undirected pairs (a, b), a < b."""
    hub = star.filter("a < 0")
    x, y, same = met(hub.join(hub.groupBy("a").agg(F.count("*").alias("size")), "a"), "a", "b", "size")
    pairs = x.join(y, same & (F.col("x.b") < F.col("y.b"))).select(F.col("x.b").alias("a"), F.col("y.b").alias("b"))
    return star.filter("a >= 0").unionByName(pairs)


def compress_blocks(g: LinkGraph, width: int | None = None) -> RelayGraph:
    """Targets in blocks of about log2(n) / 2; nodes with the same targets in a block share one relay.

    A dense graph of n nodes keeps O(n^2 / log n) edges. Only patterns that pay (as a biclique does) get a relay.
    """
    n = g.nodes.count()
    width = width or max(2, round(math.log2(max(n, 4)) / 2))
    places = dense_index(g.nodes.select("id"), ["id"], "place").select(F.col("id").alias("dst"), F.floor(F.col("place") / width).alias("block"))
    rows = g.edges.join(places, "dst").groupBy("src", "block").agg(F.array_sort(F.collect_list("dst")).alias("set"))
    groups = rows.groupBy("block", "set").agg(F.count("*").alias("c")).withColumn("d", F.size("set")).filter("c * d > c + d")
    named = dense_index(groups, ["block", "set"], "n", 1)
    member = materialize(rows.join(named.select("block", "set", (-(F.lit(PHASE) + F.col("n"))).alias("vid")), ["block", "set"]).select("src", "set", "vid"), "members")
    cover = member.select("src", F.explode("set").alias("dst"))
    sides = member.select("vid", F.lit("s").alias("side"), F.col("src").alias("id")).unionByName(member.select("vid", F.lit("t").alias("side"), F.explode("set").alias("id")).distinct())
    sides = materialize(sides.select("vid", F.lit(1).alias("phase"), "side", "id"), "bicliques")
    links = sides.select(F.when(F.col("side") == "s", F.col("id")).otherwise(F.col("vid")).alias("src"), F.when(F.col("side") == "s", F.col("vid")).otherwise(F.col("id")).alias("dst"))
    edges = materialize(g.edges.join(cover, ["src", "dst"], "left_anti").unionByName(links), "blocks")
    return finish(g.nodes, edges, sides, [{"phase": 1, "bicliques": sides.select("vid").distinct().count(), "edges_after": edges.count(), "saving": 0, "seconds": 0.0}])
