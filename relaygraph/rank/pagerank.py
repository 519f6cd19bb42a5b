"""PageRank: plain, by black-box products on the compressed graph, or as a Markov chain on the compressed graph."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..iterate import run
from ..linalg.layout import prepare
from ..linalg.spmv import multiply
from ..model import Graph, LinkGraph, RelayGraph, degrees, node_ids
from ..storage import bucket_count, materialize, tidy
from .common import RankResult, jump_vector

DANGLING = ("jump", "drop", "self")


def pagerank(g: Graph, alpha: float = 0.15, jump: DataFrame | None = None, tol: float = 1e-8, max_iter: int = 200, dangling: str = "jump", method: str | None = None, norm: str = "stochastic", start: DataFrame | None = None) -> RankResult:
    """method: 'plain' for original graphs, 'blackbox' or 'chain' for compressed ones, 'auto' to choose by cost.

    ``start`` (id, x): a vector to begin with, as the scores of an earlier state of the graph.
    """
    if method == "auto":
        method = cheapest(g)
    method = method or ("plain" if isinstance(g, LinkGraph) else "blackbox")
    if dangling not in DANGLING:
        raise ValueError(f"dangling must be one of {DANGLING}")
    if (method == "plain") != isinstance(g, LinkGraph):
        raise ValueError(f"method {method!r} does not fit {type(g).__name__}")
    return _chain(g, alpha, jump, tol, max_iter, dangling, norm, start) if method == "chain" else _power(g, alpha, jump, tol, max_iter, dangling, method, start)


def cheapest(g: Graph, barrier_seconds: float = 0.15, edges_per_second: float = 20e6, longer: float = 2.0) -> str:
    """The black box pays a barrier a level in each step, the chain about ``longer`` times as many steps."""
    if isinstance(g, LinkGraph):
        return "plain"
    read = prepare(g, "out").edges / edges_per_second
    return "blackbox" if (g.levels_out + 1) * barrier_seconds + read <= longer * (barrier_seconds + read) else "chain"


@tidy
def _power(g: Graph, alpha: float, jump: DataFrame | None, tol: float, max_iter: int, dangling: str, method: str, start: DataFrame | None) -> RankResult:
    lay = prepare(g, "out")
    first = jump_vector(node_ids(g), jump).join(degrees(g).select("id", "outdeg"), "id")
    first = first.withColumn("x", F.col("j")) if start is None else first.join(jump_vector(node_ids(g), start).withColumnRenamed("j", "x"), "id")
    first = first.select("id", "j", "outdeg", "x", F.lit(0.0).alias("delta"))

    def step(s: DataFrame, totals: dict) -> DataFrame:
        got = multiply(g, s.filter("outdeg > 0").selectExpr("id", "x / outdeg as y"))
        lost = float(totals["lost"] or 0.0) if dangling == "jump" else 0.0
        own = "if(outdeg = 0, x, 0D)" if dangling == "self" else "0D"
        new = f"{1 - alpha!r}D * (coalesce(y, 0D) + {own} + {lost!r}D * j) + {alpha!r}D * j"
        return s.drop("delta").join(got, "id", "left").selectExpr("id", "j", "outdeg", f"{new} as x", f"abs({new} - x) as delta")

    last, report = run(first, step, {"lost": F.when(F.col("outdeg") == 0, F.col("x")), "mass": F.col("x")}, tol, max_iter, method, lay.buckets)
    report.syncs_per_iter = 1 + lay.levels
    report.touched = lay.edges + g.nodes.count()
    return RankResult(last.select("id", F.col("x").alias("score")), report)


def build_chain(c: RelayGraph) -> DataFrame:
    """(src, dst, w): transition weights of the compressed graph, delta(dst) / gamma(src)."""
    up = c.nodes.select(F.col("id").alias("src"), "gamma")
    down = c.nodes.select(F.col("id").alias("dst"), "delta")
    return c.edges.select("src", "dst").join(up, "src").join(down, "dst").select("src", "dst", (F.col("delta") / F.col("gamma")).alias("w"))


def stationary(weighted: DataFrame | Graph, nodes: DataFrame, alpha: float, may_jump: Column | None = None, tol: float = 1e-8, max_iter: int = 400, norm: str = "stochastic", dangling: str = "jump", start: DataFrame | None = None):
    """Stationary vector of any weighted chain: (state with id, j, x; report).

    weighted: (src, dst, w) with out-weights that sum to 1; nodes: (id, j). Nodes for which ``may_jump`` is false pass
    all their mass on. norm 'linear' adds alpha * j whatever the mass is. ``start``: (id, x) instead of j.
    A compressed graph is refused here: only the chains of ``build_chain`` are known to carry over to it, as others
    depend on how a walk reached a relay.

    What jumps and what is lost comes back along ``nodes``, so the stationary vector is, but for a factor, the sum of all
    walks from there. Where mass is lost, that sum is made first: it ends with the walks, not only as what came back
    fades. The chain's own steps go on from it, until one meets ``tol``.
    """
    if isinstance(weighted, (LinkGraph, RelayGraph)):
        raise ValueError("a general stochastic matrix has no chain on a compressed graph; give weighted edges of the original one")
    edges = weighted.count()
    b = bucket_count(weighted.sparkSession, edges)
    w = materialize(weighted.select("src", "dst", "w").repartition(b, "src"), "chain", bucket=("src", b))
    hop = F.col("id") >= 0 if may_jump is None else may_jump
    leaves = w.select(F.col("src").alias("id")).distinct().withColumn("out", F.lit(True))
    s = nodes.join(leaves, "id", "left").withColumn("dead", F.col("out").isNull())
    s = s.withColumn("x", F.col("j")) if start is None else s.join(start.select("id", "x"), "id", "left").withColumn("x", F.coalesce("x", F.lit(0.0)))
    s = s.select("id", "j", hop.alias("hop"), "dead", "x", F.lit(0.0).alias("delta"))

    def step(s: DataFrame, totals: dict, back: float | None = None) -> DataFrame:
        sent = s.selectExpr("id as __s", f"x * if(hop, {1 - alpha!r}D, 1D) as m")
        got = w.join(sent.hint("shuffle_hash"), F.expr("src = __s")).groupBy(F.expr("dst as id")).agg(F.expr("sum(m * w) as y"))
        to_jump = alpha * (totals["jumping"] or 0.0 if norm == "stochastic" else 1.0) + ((1 - alpha) * (totals["lost"] or 0.0) if dangling == "jump" else 0.0) if back is None else back
        own = f"if(dead, {1 - alpha!r}D * x, 0D)" if dangling == "self" else "0D"
        new = f"coalesce(y, 0D) + {own} + {float(to_jump)!r}D * j"
        return s.drop("delta").join(got, "id", "left").selectExpr("id", "j", "hop", "dead", f"{new} as x", f"abs({new} - x) as delta")

    asked, before = {"jumping": F.when(F.col("hop"), F.col("x")), "lost": F.when(F.col("dead"), F.col("x")), "mass": F.col("x")}, None
    if dangling == "jump" and tol > 0 and start is None and nodes.join(leaves, "id", "left_anti").limit(1).count():
        s, before = run(s, lambda s, _: step(s, {}, 1.0), {}, tol, max_iter - 1, "chain", b)
        mass, lost = (float(x or 0.0) for x in s.agg(F.sum(asked["mass"]), F.sum(asked["lost"])).first())
        factor = (1.0 / mass if mass else 1.0) if norm == "stochastic" else alpha / max(1 - (1 - alpha) * lost, 1e-300)
        s = s.selectExpr("id", "j", "hop", "dead", f"x * {factor!r}D as x", "0D as delta")
    last, report = run(s, step, asked, tol, max_iter - (before.iterations if before else 0), "chain", b)
    if before:
        report.iterations, report.seconds, report.deltas = report.iterations + before.iterations, report.seconds + before.seconds, before.deltas + report.deltas
    report.touched = edges + nodes.count()
    return last, report


@tidy
def _chain(c: RelayGraph, alpha: float, jump: DataFrame | None, tol: float, max_iter: int, dangling: str, norm: str, start: DataFrame | None) -> RankResult:
    padded = c.nodes.select("id").join(jump_vector(node_ids(c), jump), "id", "left").select("id", F.coalesce("j", F.lit(0.0)).alias("j"))
    last, report = stationary(build_chain(c), padded, alpha, F.col("id") >= 0, tol, max_iter, norm, dangling, start)
    sums = last.agg(F.sum(F.when(F.col("id") >= 0, F.col("x"))), F.sum("x")).first()
    report.beta = sums[0] / sums[1] if sums[1] else 1.0
    return RankResult(last.filter("id >= 0").select("id", (F.col("x") / F.lit(float(sums[0] or 1.0))).alias("score")), report)
