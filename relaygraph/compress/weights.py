"""Ranks and path counts of relays.

rank_out of a relay: 0 if only real nodes link to it, else one more than the largest of its relay in-neighbours;
rank_in mirrors it.  delta: real targets below a relay; gamma: real targets of any node, i.e. its original out-degree;
lambda and phi mirror them.  All follow from the few edges between relays by as many rounds as there are levels.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg.layout import prepare
from ..linalg.spmv import relay_spmv
from ..model import RelayGraph
from ..storage import bucket_count, materialize, materialize_with, partitions, tidy


def ranks(relays: DataFrame, inner: DataFrame, max_rounds: int = 1_000) -> tuple[DataFrame, int, int]:
    """(id, rank_out, rank_in) for ``relays``, and the numbers of levels; ``inner`` has the edges between them.

    In round k the relays at the end of a way of k links are met, in both directions at once; the last round that
    meets a relay is its rank.
    """
    both = materialize(inner.select("src", "dst", F.lit("out").alias("way")).unionByName(inner.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit("in").alias("way"))), "inner")
    met, top, front = relays.select("id", F.lit("out").alias("way"), F.lit(0).alias("k")), {"out": 0, "in": 0}, None
    for k in range(1, max_rounds + 1):
        step = both if front is None else both.join(front.select(F.col("id").alias("src"), "way"), ["src", "way"])
        front, seen = materialize_with(step.select(F.col("dst").alias("id"), "way").distinct().withColumn("k", F.lit(k)), "front", out=F.count_if(F.col("way") == "out"), into=F.count_if(F.col("way") == "in"))
        top = {"out": k if seen["out"] else top["out"], "in": k if seen["into"] else top["in"]}
        if not (seen["out"] or seen["into"]):
            place = lambda way: F.coalesce(F.max(F.when(F.col("way") == way, F.col("k"))), F.lit(0)).alias(f"rank_{way}")
            return met.groupBy("id").agg(place("out"), place("in")), top["out"] + 1, top["in"] + 1
        met = met.unionByName(front)
    raise ValueError("relays form a cycle")


@tidy
def finish(names: DataFrame, edges: DataFrame, sides: DataFrame, log: list[dict]) -> RelayGraph:
    """Ranks, levels and path counts for compressed ``edges``.

    The counts are products with the vector of ones: pushed along links they count the real nodes that lead to a node,
    against links those that it leads to.
    """
    spark = edges.sparkSession
    left = log[-1]["edges_after"] if log else edges.count()
    with partitions(spark, bucket_count(spark, left)):
        sides = materialize(sides, "bicliques")
        relays = materialize(sides.filter("side = 's'").select(F.col("vid").alias("id"), "phase").distinct(), "relays")
        if relays.limit(1).count():
            known, n_out, n_in = ranks(relays, edges.filter("src < 0 and dst < 0"))
            known = materialize(known, "ranks")
        else:
            known, n_out, n_in = relays.select("id", F.lit(0).alias("rank_out"), F.lit(0).alias("rank_in")), 0, 0
        level = lambda side, a, b: known.select(F.col("id").alias(side), F.col("rank_out").alias(a), F.col("rank_in").alias(b))
        e = edges.join(level("src", "lvl_out", "tgt_in"), "src", "left").join(level("dst", "tgt_out", "lvl_in"), "dst", "left")
        e = materialize(e.select("src", "dst", *[F.coalesce(c, F.lit(-1)).alias(c) for c in ("lvl_out", "tgt_out", "lvl_in", "tgt_in")]), "relay-edges")
        c = RelayGraph(names.select("id"), e, sides, names, n_out, n_in, log)
        prepare(c, "out", "in")
        one = names.select("id", F.lit(1).cast("long").alias("x"))
        down, up = (relay_spmv(c, one, way, extend=True).withColumnRenamed("x", name) for way, name in (("in", "gamma"), ("out", "phi")))
        base = names.select("id", F.lit(False).alias("is_virtual"), F.lit(0).alias("phase"), F.lit(-1).alias("rank_out"), F.lit(-1).alias("rank_in"))
        base = base.unionByName(relays.join(known, "id").select("id", F.lit(True).alias("is_virtual"), "phase", "rank_out", "rank_in"))
        zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
        nodes = base.join(down, "id", "left").join(up, "id", "left").select("*", *[F.when(F.col("id") >= 0, 1).otherwise(F.coalesce(a, F.lit(0))).cast("long").alias(b) for a, b in (("gamma", "delta"), ("phi", "lambda"))])
        c.nodes = materialize(nodes.select("id", "is_virtual", "phase", "rank_out", "rank_in", "delta", zero("gamma"), "lambda", zero("phi")), "nodes")
    return c
