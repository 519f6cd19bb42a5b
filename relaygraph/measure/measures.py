"""Cost and accuracy measures."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..compress.engine import decompress
from ..compress.gaps import adjacency, encode_gaps
from ..iterate import RunReport
from ..model import LinkGraph, RelayGraph


def stats(g: LinkGraph, c: RelayGraph) -> dict[str, float]:
    """Sizes, ratio, node growth, phases, longest and mean path of relays between linked nodes."""
    n, e = g.nodes.count(), g.edges.count()
    n2, e2 = c.nodes.count(), c.edges.count()
    hops = decompress(c, with_paths=True).agg(F.max(F.size("via") + 1), F.avg(F.size("via") + 1)).first()
    return {"nodes": n, "edges": e, "relay_nodes": n2, "relay_edges": e2, "ratio": e / max(e2, 1), "node_growth": n2 / max(n, 1), "depth": max(x["phase"] for x in c.log), "max_hops": hops[0] or 0, "mean_hops": hops[1] or 0.0}


def touches(g: LinkGraph | RelayGraph) -> int:
    """Edges and nodes read by one product."""
    return g.edges.count() + g.nodes.count()


def storage(g: LinkGraph, c: RelayGraph) -> dict[str, float]:
    """Gap-coded bytes: both directions of the original; one order for the chain; for the black box also the in-lists
    and the second order of relays; and the bytes of the path counts beside the compressed lists."""
    size = lambda edges: encode_gaps(adjacency(edges)).agg(F.sum(F.length("gaps") + 8)).first()[0] or 0
    back = lambda e: e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    e = c.edges.select("src", "dst")
    plain_out, plain_in, out, relay_in = size(g.edges), size(back(g.edges)), size(e), size(back(e.filter("dst < 0")))
    relays = c.nodes.filter("id < 0").count()
    plain, chain, box = plain_out + plain_in, out + 16 * relays, out + relay_in + 8 * relays
    return {"plain": plain, "chain": chain, "blackbox": box, "reduction_chain": plain / max(chain, 1), "reduction_blackbox": plain / max(box, 1), "weights_overhead": 16 * relays / max(out, 1), "bits_per_edge_plain": 8 * plain_out / max(g.edges.count(), 1), "bits_per_edge_relay": 8 * out / max(g.edges.count(), 1)}


def speedup(base: RunReport, other: RunReport) -> float:
    """Ratio of total times, not of times per iteration."""
    return base.seconds / other.seconds if other.seconds else math.inf


def compare(p: DataFrame, q: DataFrame, top: int = 10, score: str = "score") -> dict[str, float]:
    """L1 and largest difference, and the overlap and Kendall tau of the first ``top`` rows of p."""
    both = p.select("id", F.col(score).alias("a")).join(q.select("id", F.col(score).alias("b")), "id", "full").select("id", F.coalesce("a", F.lit(0.0)).alias("a"), F.coalesce("b", F.lit(0.0)).alias("b"))
    sums = both.agg(F.sum(F.abs(F.col("a") - F.col("b"))), F.max(F.abs(F.col("a") - F.col("b")))).first()
    one, two = ([tuple(r) for r in both.orderBy(F.col(c).desc(), "id").limit(top).select("id", "a", "b").collect()] for c in ("a", "b"))
    pairs = [(x, y) for i, x in enumerate(one) for y in one[i + 1 :]]
    tau = sum((x[2] > y[2]) - (x[2] < y[2]) for x, y in pairs) / max(len(pairs), 1)
    return {"l1": sums[0] or 0.0, "linf": sums[1] or 0.0, "overlap": len({x[0] for x in one} & {x[0] for x in two}) / max(len(one), 1), "tau": tau}


def sketch_error(estimate: DataFrame, exact: DataFrame) -> dict[str, float]:
    e = estimate.select("id", "estimate").join(exact.select("id", "n"), "id").select((F.abs(F.col("estimate") - F.col("n")) / F.col("n")).alias("e"))
    r = e.agg(F.avg("e"), F.percentile_approx("e", 0.95, 10_000)).first()
    return {"mean": r[0] or 0.0, "p95": r[1] or 0.0}


def phase_report(c: RelayGraph) -> DataFrame:
    """Relays by phase and rank, with subtotals."""
    relays = c.nodes.filter("is_virtual")
    return relays.rollup("phase", "rank_out").agg(F.count("*").alias("relays"), F.max("delta").alias("widest"))


def methods_table(rows: DataFrame) -> DataFrame:
    """Reports (graph, method, measure, value) as one row per graph and measure, one column per method."""
    return rows.groupBy("graph", "measure").pivot("method").agg(F.first("value"))


def running_share(scores: DataFrame) -> DataFrame:
    """(id, score, share): share of the mass in the best nodes up to each; a check on small results."""
    w = Window.orderBy(F.col("score").desc(), "id").rowsBetween(Window.unboundedPreceding, 0)
    return scores.withColumn("share", F.sum("score").over(w))
