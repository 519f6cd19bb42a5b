"""Compression: phases of mining and rewriting, then ranks and path counts."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PHASE, GroupGraph, LinkGraph, RelayGraph, link_count
from ..storage import bucket_count, materialize, materialize_with, partitions, tidy
from .mining import baskets, mine_phase, minhash_clusters
from .weights import finish

MEMBERS = "vid long, phase int, side string, id long"


def star(b: DataFrame, member: DataFrame, phase: int) -> tuple[DataFrame, DataFrame, dict]:
    """Replace every chosen biclique S x T by edges S -> w and w -> T: (new edges, members, totals)."""
    spark = b.sparkSession
    covered = lambda chosen: b.join(chosen, "src").filter("pos between lo and hi").select("vid", (F.col("pos") - F.col("lo")).alias("k"), "dst")
    place = lambda chosen: covered(chosen).groupBy("vid", "k").agg(F.min("dst").alias("dst"), F.max("dst").alias("high"))
    targets, seen = materialize_with(place(member), "targets", clash=F.count_if(F.col("dst") != F.col("high")))
    if seen["clash"]:  # two lists with equal hashes: not a biclique
        bad = targets.filter("dst <> high").select("vid").distinct()
        member, targets = (materialize(x.join(bad, "vid", "left_anti"), "apart") for x in (member, targets))
    sides = member.select("vid", F.lit("s").alias("side"), F.col("src").alias("id")).unionByName(targets.select("vid", F.lit("t").alias("side"), F.col("dst").alias("id")))
    left = b.join(member, "src", "left").filter("vid is null or pos is null or pos not between lo and hi").select("src", "dst", F.lit(0).alias("new"))
    links = member.select("src", F.col("vid").alias("dst"), F.lit(0).alias("new")).unionByName(targets.select(F.col("vid").alias("src"), "dst", (F.col("k") == 0).cast("int").alias("new")))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    whole = left.unionByName(links).repartition(n, "src")
    edges, totals = materialize_with(whole, f"phase{phase}", ("src", n), edges=F.count(F.lit(1)), relays=F.sum("new"))
    return edges.select("src", "dst"), sides.select("vid", F.lit(phase).alias("phase"), "side", "id"), totals


@tidy
def compress(g: LinkGraph, max_phases: int = 8, min_saving: int = 1, min_gain_ratio: float = 0.0, order: str = "indegree", kind: str = "prefix", max_prefix: int = 4096, max_seg: int = 8, second_pass: bool = True) -> RelayGraph:
    """Compress ``g`` in phases until none saves more than ``min_gain_ratio`` of the edges, or ``max_phases``.

    A phase is four jobs over one partitioning by source: lists, choice, targets and edges. Where links follow from
    groups, the groups' bicliques are the first phase and later ones go on with its edges.
    """
    spark = g.edges.sparkSession
    edges, left = g.edges.select("src", "dst"), link_count(g)
    sides = spark.createDataFrame([], MEMBERS)
    log = [{"phase": 0, "bicliques": 0, "edges_after": left, "saving": 0, "seconds": 0.0}]
    known = int(isinstance(g, GroupGraph) and max_phases > 0 and g.links - g.star_links > min_gain_ratio * g.links)
    if known:
        edges, left, sides = g.star, g.star_links, g.sides
        log.append({"phase": 1, "bicliques": g.relays, "edges_after": left, "saving": g.links - left, "seconds": 0.0})
    for phase in range(1 + known, max_phases + 1):
        began, n = time.time(), bucket_count(spark, left)
        with partitions(spark, n):
            clusters = materialize(minhash_clusters(edges), "clusters") if order == "cluster" else None
            b = materialize(baskets(edges, order, max_prefix, clusters), "baskets", bucket=("src", n))
            member, seen = materialize_with(mine_phase(b, phase, min_saving, kind, max_seg, second_pass), "members", ("src", n), n=F.count(F.lit(1)))
            if not seen["n"]:
                break
            new, own, totals = star(b, member, phase)
        now = totals["edges"]
        if left - now <= min_gain_ratio * left:
            break
        log.append({"phase": phase, "bicliques": totals["relays"] or 0, "edges_after": now, "saving": left - now, "seconds": time.time() - began})
        edges, left, sides = new, now, sides.unionByName(own)
    return finish(g.nodes, edges, sides, log)


@tidy
def at_phase(c: RelayGraph, phase: int) -> RelayGraph:
    """The graph as it was after ``phase``: relays of later phases are expanded again, latest first."""
    edges = c.edges.select("src", "dst")
    for p in range(max((x["phase"] for x in c.log), default=0), phase, -1):
        low, high = -(p + 1) * PHASE, -p * PHASE
        mine = lambda x: (F.col(x) > low) & (F.col(x) < high)  # noqa: B023, E731
        into, out = edges.filter(mine("dst")), edges.filter(mine("src"))
        wide = into.select("src", F.col("dst").alias("w")).join(out.select(F.col("src").alias("w"), "dst"), "w").select("src", "dst")
        edges = materialize(edges.filter(~mine("src") & ~mine("dst")).unionByName(wide), "expanded")
    return finish(c.names, edges, c.bicliques.filter(F.col("phase") <= phase), [x for x in c.log if x["phase"] <= phase])


def decompress(c: RelayGraph, with_paths: bool = False) -> DataFrame:
    """The original edges (src, dst[, via: relays on the way]); each comes from exactly one path."""
    e = c.edges.select("src", "dst")
    hop = e.filter("src < 0").select(F.col("src").alias("w"), F.col("dst").alias("next"))
    front = e.filter("src >= 0").withColumn("via", F.array().cast("array<bigint>"))
    done = front.filter("dst >= 0")
    for _ in range(c.levels_out):
        front = front.filter("dst < 0").join(hop, F.col("dst") == F.col("w")).select("src", F.col("next").alias("dst"), F.concat("via", F.array("w")).alias("via"))
        done = done.unionByName(front.filter("dst >= 0"))
    return done if with_paths else done.select("src", "dst")
