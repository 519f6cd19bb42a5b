"""Checks of a compression against the original graph; every value of the report is a number of violations."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..model import LinkGraph, RelayGraph
from .engine import decompress


def validate(c: RelayGraph, g: LinkGraph) -> dict[str, int]:
    """loops, parallel edges, lost, extra and repeated edges after decompression, rank and count violations."""
    e, back = c.edges.select("src", "dst"), decompress(c)
    real = c.real.select("id", "gamma", "phi").join(g.degrees(), "id")
    relay = c.nodes.filter("id < 0")
    longest = max((2 ** x["phase"] for x in c.log), default=1)
    paths = decompress(c, with_paths=True)
    saved = c.bicliques.groupBy("vid", "side").agg(F.count("*").alias("n")).groupBy("vid").agg(F.max(F.when(F.col("side") == "s", F.col("n"))).alias("s"), F.max(F.when(F.col("side") == "t", F.col("n"))).alias("t"))
    gain = saved.agg(F.sum(F.col("s") * F.col("t") - F.col("s") - F.col("t"))).first()[0] or 0
    return {
        "loops": e.filter("src = dst").count(),
        "parallel": e.count() - e.distinct().count(),
        "lost": g.edges.join(back, ["src", "dst"], "left_anti").count(),
        "extra": back.join(g.edges, ["src", "dst"], "left_anti").count(),
        "repeated": back.count() - back.distinct().count(),
        "rank_out": c.edges.filter("src < 0 and dst < 0 and lvl_out >= tgt_out").count(),
        "rank_in": c.edges.filter("src < 0 and dst < 0 and lvl_in >= tgt_in").count(),
        "out_degree": real.filter("gamma <> outdeg").count(),
        "in_degree": real.filter("phi <> indeg").count(),
        "relay_counts": relay.filter("gamma <> delta or phi <> lambda or delta < 1 or lambda < 1").count(),
        "too_long": paths.filter(F.size("via") + 1 > longest).count(),
        "saving": abs(g.edges.count() - e.count() - gain),
    }
