"""Connected components by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize, materialize_with, tidy


def _large_star(e: DataFrame) -> DataFrame:
    """Each node hands its larger neighbours to the smallest node around it."""
    both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()


def _small_star(e: DataFrame) -> DataFrame:
    """Each node and its smaller neighbours join the smallest of these. Edges go from larger to smaller here."""
    least = e.groupBy("a").agg(F.min("b").alias("m"))
    moved = e.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()


@tidy
def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(id, component) for every end point of ``edges``; component is the smallest id that is reachable.

    Rounds grow with the logarithm of the longest path.  Each round writes its edges to the shared folder, and only
    a count and a checksum reach the driver.  Null ends and loops are left out (a node with loops only has no row).
    """
    raw = edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b"), (F.col(a).isNull() | F.col(b).isNull()).alias("n"))
    e = materialize(raw.filter("not n and a <> b").drop("n").distinct(), "edges")
    seen = None
    for _ in range(max_rounds):
        e, now = materialize_with(_small_star(_large_star(e)), "edges", n=F.count(F.lit(1)), h=F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")))
        if now == seen or not now["n"]:
            break
        seen = now
    else:
        raise RuntimeError(f"components have not settled in {max_rounds} rounds")
    return e.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(e.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct())
