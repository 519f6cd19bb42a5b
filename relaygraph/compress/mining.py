"""Mining of edge-disjoint bicliques, as one relational plan.

A node's targets are ordered by how many nodes link to them.  Nodes whose ordered lists begin alike share a biclique
with the common beginning.  A beginning is told by the exclusive or of two hashes of its targets: as all lists follow
one order, the set of targets fixes their sequence, so no prefix tree and no arrays are built.  A beginning of depth d
that c nodes share replaces c * d edges by c + d.  Each node takes the best beginning of its list, so the bicliques of
a phase are edge-disjoint; nodes whose choice fails join one of their beginnings that was accepted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import PHASE
from ..storage import materialize

#: Relays of a phase are numbered in so many slices of their hashes, each by itself, so that no single task numbers all.
SLICES = 1 << 12


def baskets(edges: DataFrame, order: str = "indegree", max_prefix: int = 4096, clusters: DataFrame | None = None) -> DataFrame:
    """(src, dst, pos, h1, h2): all edges; targets in order have their place and the hashes of the list up to each.

    order 'indegree': most linked first; 'cluster': most linked within the node's cluster (src, cluster) first.
    Targets that nothing else links to cannot be shared and have no place, nor have those after ``max_prefix``.
    """
    if order == "cluster":
        own = edges.join(clusters, "src")
        ranked = own.join(own.groupBy("cluster", "dst").agg(F.count("*").alias("c")), ["cluster", "dst"])
        salt = F.col("cluster")
    elif order == "indegree":
        ranked, salt = edges.join(edges.groupBy("dst").agg(F.count("*").alias("c")), "dst"), F.lit(0)
    else:
        raise ValueError(f"unknown order {order!r}")
    w = Window.partitionBy("src").orderBy(F.col("c").desc(), "dst")
    running = w.rowsBetween(Window.unboundedPreceding, 0)
    b = ranked.select("src", "dst", "c", F.row_number().over(w).alias("pos"), F.bit_xor(F.xxhash64("dst", salt)).over(running).alias("h1"), F.bit_xor(F.xxhash64(F.lit(1), "dst", salt)).over(running).alias("h2"))
    return b.select("src", "dst", F.when((F.col("c") > 1) & (F.col("pos") <= max_prefix), F.col("pos")).alias("pos"), "h1", "h2")


def candidates(b: DataFrame, kind: str = "prefix", max_seg: int = 8) -> DataFrame:
    """(src, lo, hi, h1, h2): possible target ranges lo..hi of each list; 'segment' adds those that begin later."""
    first = b.filter("pos >= 2").select("src", F.lit(1).alias("lo"), F.col("pos").alias("hi"), "h1", "h2")
    if kind == "prefix":
        return first
    if kind != "segment":
        raise ValueError(f"unknown candidates {kind!r}")
    x, y = b.alias("x"), b.alias("y")
    later = x.join(y, (F.col("x.src") == F.col("y.src")) & (F.col("y.pos") - F.col("x.pos")).between(2, max_seg))
    part = later.select("x.src", (F.col("x.pos") + 1).alias("lo"), F.col("y.pos").alias("hi"), F.col("x.h1").bitwiseXOR(F.col("y.h1")).alias("h1"), F.col("x.h2").bitwiseXOR(F.col("y.h2")).alias("h2"))
    return first.unionByName(part)


def mine_phase(b: DataFrame, phase: int, min_saving: int = 1, kind: str = "prefix", max_seg: int = 8, second_pass: bool = True) -> DataFrame:
    """(src, lo, hi, vid): one row for each node that joins a biclique, from written ``baskets``.

    What several later steps read is written once, as each of them would otherwise sort all beginnings again.
    """
    key = ["h1", "h2", "d"]
    every = candidates(b, kind, max_seg).withColumn("d", F.col("hi") - F.col("lo") + 1)
    saves = F.col("c") * F.col("d") - F.col("c") - F.col("d")
    support = every.groupBy(*key).agg(F.count("*").alias("c")).filter("c > 1").withColumn("saving", saves).filter(F.col("saving") >= min_saving)
    offers = materialize(every.join(support, key), "offers")

    def best(rows: DataFrame) -> DataFrame:
        return rows.groupBy("src").agg(F.max(F.struct("saving", "d", "h1", "h2", "lo", "hi")).alias("b")).select("src", "b.*").drop("saving")

    picked = materialize(best(offers), "picked")
    taken = picked.groupBy(*key).agg(F.count("*").alias("c")).withColumn("saving", saves).filter((F.col("c") > 1) & (F.col("saving") >= min_saving))
    taken = materialize(taken, "taken")
    choice = picked.join(taken.select(*key), key).select("src", *key, "lo", "hi")
    if second_pass:
        losers = offers.drop("c", "saving").join(choice.select("src"), "src", "left_anti").join(taken, key)
        choice = choice.unionByName(best(losers).select("src", *key, "lo", "hi"))
    #: Numbers follow from the hashes alone, so a task that is run again gives the same ones.
    within = Window.partitionBy("slice").orderBy(*key)
    named = taken.select(*key, F.pmod("h1", F.lit(SLICES)).alias("slice")).withColumn("n", F.row_number().over(within))
    number = F.lit(phase * PHASE) + F.col("n").cast("long") * SLICES + F.col("slice")
    return choice.join(named.select(*key, (-number).alias("vid")), key).select("src", "lo", "hi", "vid")


def minhash_clusters(edges: DataFrame, bands: int = 4, rows: int = 2) -> DataFrame:
    """(src, cluster): nodes that agree on the ``rows`` least hashes of some band of their targets.

    A node is in a cluster by each band; it takes the one with most members, ties by the cluster's hash.
    """
    least = edges.groupBy("src").agg(*[F.min(F.xxhash64(F.lit(i), "dst")).alias(f"m{i}") for i in range(bands * rows)])
    keys = F.array(*[F.xxhash64(F.lit(k), *[f"m{k * rows + i}" for i in range(rows)]) for k in range(bands)])
    banded = least.select("src", F.explode(keys).alias("cluster"))
    size = banded.groupBy("cluster").agg(F.count("*").alias("n"))
    return banded.join(size, "cluster").groupBy("src").agg(F.max(F.struct("n", "cluster")).alias("b")).select("src", F.col("b.cluster").alias("cluster"))
