"""HITS: hubs and authorities by alternating products; on compressed graphs as a black box only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..iterate import run
from ..linalg.layout import prepare
from ..linalg.spmv import as_operator, links_at
from ..model import Graph, LinkGraph
from ..storage import materialize, materialize_with, tidy
from .common import RankResult


def hits(g: Graph, tol: float = 1e-8, max_iter: int = 200, norm: str = "l2", method: str | None = None) -> RankResult:
    """a = E^T h and h = E a, each scaled to norm 1 in every step; scores are (id, authority, hub).

    There is no chain form: the scaling of each step is no property of a Markov chain.
    """
    if method == "chain":
        raise ValueError("HITS scales its vectors in every step and has no Markov-chain form; use the black box")
    return _alternate(g, tol, max_iter, norm)


@tidy
def _alternate(g: Graph, tol: float, max_iter: int, norm: str) -> RankResult:
    op, lay = as_operator(g), prepare(g, "out", "in")
    size = (lambda c: F.col(c) * F.col(c)) if norm == "l2" else (lambda c: F.abs(c))
    root = (lambda v: float(v or 1.0) ** 0.5) if norm == "l2" else (lambda v: float(v or 1.0))
    s = op.ids.select("id", F.lit(1.0).alias("a"), F.lit(1.0).alias("h"), F.lit(0.0).alias("delta"))

    def step(s: DataFrame, totals: dict) -> DataFrame:
        a, seen = materialize_with(op.t(s.select("id", (F.col("h") / F.lit(root(totals["hh"]))).alias("na"))), "authority", ("id", lay.buckets), n=F.sum(size("na")))
        na = root(seen["n"])
        a = a.select("id", (F.col("na") / F.lit(na)).alias("na"))
        h = op.n(a.select("id", F.col("na").alias("nh")))
        new = s.drop("delta").join(a, "id", "left").join(h, "id", "left")
        new = new.withColumns({"na": F.coalesce("na", F.lit(0.0)), "nh": F.coalesce("nh", F.lit(0.0))})
        return new.select("id", F.col("na").alias("a"), F.col("nh").alias("h"), F.abs(F.col("na") - F.col("a")).alias("delta"))

    last, report = run(s, step, {"hh": size("h")}, tol, max_iter, "hits", lay.buckets)
    report.syncs_per_iter = 2 if isinstance(g, LinkGraph) else 2 + g.levels_out + g.levels_in
    report.touched = 2 * (lay.edges + g.nodes.count())
    n = root(last.agg(F.sum(size("h"))).first()[0])
    return RankResult(last.select("id", F.col("a").alias("authority"), (F.col("h") / F.lit(n)).alias("hub")), report)


@tidy
def focused_graph(g: Graph, root: DataFrame, hops: int = 1, max_in: int = 50) -> LinkGraph:
    """The graph around a query's root set (id): nodes it links to, up to ``max_in`` nodes that link to each of its
    nodes (smallest ids), and all links among them. Up to 1,000 nodes at a time are looked up near them only."""
    found = materialize(root.select("id").distinct(), "root")
    for _ in range(hops):
        out, into = links_at(g, found, "out"), links_at(g, found, "in")
        place = F.row_number().over(Window.partitionBy("dst").orderBy("src"))
        into = into.withColumn("n", place).filter(F.col("n") <= max_in)
        found = materialize(found.unionByName(out.selectExpr("dst as id")).unionByName(into.selectExpr("src as id")).distinct(), "root")
    names = g.nodes if isinstance(g, LinkGraph) else g.names
    own = links_at(g, found, "out").join(found.selectExpr("id as dst"), "dst", "left_semi").select("src", "dst")
    return LinkGraph(materialize(own, "edges"), materialize(names.join(found, "id", "left_semi"), "nodes"))
