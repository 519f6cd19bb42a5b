"""SALSA: plain, by black-box products, or as a chain on the compressed graph whose relays keep their role."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..compress.engine import decompress
from ..iterate import run
from ..linalg.layout import prepare
from ..linalg.spmv import as_operator
from ..model import Graph, LinkGraph, RelayGraph, degrees
from ..operators.components import connected_components
from ..storage import bucket_count, materialize, tidy
from .common import RankResult


def salsa(g: Graph, lazy: float = 0.15, tol: float = 1e-8, max_iter: int = 400, method: str | None = None, form: str = "joint", role_swap: bool = True) -> RankResult:
    """Authority and hub scores, each summing to 1 over the nodes of its side.

    lazy: share of a real node's mass that stays; it does not move the fixed point. form 'two_step' (plain and black
    box) steps h, then a from the new h. role_swap=False is the chain that wrongly lets relays alternate roles.
    """
    method = method or ("plain" if isinstance(g, LinkGraph) else "blackbox")
    if (method == "plain") != isinstance(g, LinkGraph):
        raise ValueError(f"method {method!r} does not fit {type(g).__name__}")
    return _chain(g, lazy, tol, max_iter, role_swap) if method == "chain" else _power(g, lazy, tol, max_iter, form, method)


@tidy
def _power(g: Graph, lazy: float, tol: float, max_iter: int, form: str, method: str) -> RankResult:
    op, lay = as_operator(g), prepare(g, "out", "in")
    d = degrees(g)
    n_a, n_h = (float(x or 1) for x in d.agg(F.count_if(F.col("indeg") > 0), F.count_if(F.col("outdeg") > 0)).first())
    s = d.select("id", "outdeg", "indeg", F.when(F.col("indeg") > 0, 1 / n_a).otherwise(0.0).alias("a"), F.when(F.col("outdeg") > 0, 1 / n_h).otherwise(0.0).alias("h"), F.lit(0.0).alias("delta"))

    keep = 0.0 if form == "two_step" else lazy

    def step(s: DataFrame, totals: dict) -> DataFrame:
        h = op.n(s.filter("indeg > 0").selectExpr("id", "a / indeg as nh"))
        if form == "two_step":
            a = op.t(h.join(s.select("id", "outdeg"), "id").selectExpr("id", "nh / outdeg as na"))
        else:
            a = op.t(s.filter("outdeg > 0").selectExpr("id", "h / outdeg as na"))
        na, nh = (f"{keep!r}D * {x} + {1 - keep!r}D * coalesce(n{x}, 0D)" for x in ("a", "h"))
        return s.drop("delta").join(a, "id", "left").join(h, "id", "left").selectExpr("id", "outdeg", "indeg", f"{na} as a", f"{nh} as h", f"abs({na} - a) + abs({nh} - h) as delta")

    last, report = run(s, step, {"a": F.col("a")}, tol, max_iter, method, lay.buckets)
    report.syncs_per_iter = 2 if isinstance(g, LinkGraph) else 2 + g.levels_out + g.levels_in
    report.touched = 2 * (lay.edges + g.nodes.count())
    return RankResult(_scaled(last), report)


def _scaled(last: DataFrame) -> DataFrame:
    a, h = (float(x or 1.0) for x in last.filter("id >= 0").agg(F.sum("a"), F.sum("h")).first())
    return last.filter("id >= 0").select("id", (F.col("a") / F.lit(a)).alias("authority"), (F.col("h") / F.lit(h)).alias("hub"))


def build_chain(c: RelayGraph) -> DataFrame:
    """(src, dst, forward, backward): delta(dst)/gamma(src) along a link, lambda(src)/phi(dst) against it."""
    up = c.nodes.select(F.col("id").alias("src"), "gamma", "lambda")
    down = c.nodes.select(F.col("id").alias("dst"), "delta", "phi")
    return c.edges.select("src", "dst").join(up, "src").join(down, "dst").select("src", "dst", (F.col("delta") / F.col("gamma")).alias("forward"), (F.col("lambda") / F.col("phi")).alias("backward"))


@tidy
def _chain(c: RelayGraph, lazy: float, tol: float, max_iter: int, role_swap: bool) -> RankResult:
    edges = c.edges.count()
    k = bucket_count(c.edges.sparkSession, edges)
    w = build_chain(c)
    #: Hub mass moves from sources, authority mass from targets; each has its order, so no step shuffles the edges.
    ahead = materialize(w.select("src", "dst", F.col("forward").alias("w")).repartition(k, "src"), "forward", bucket=("src", k))
    back = materialize(w.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("backward").alias("w")).repartition(k, "src"), "backward", bucket=("src", k))
    real = F.col("id") >= 0
    n = [float(x or 1) for x in c.real.agg(F.count_if(F.col("phi") > 0), F.count_if(F.col("gamma") > 0)).first()]
    s = c.nodes.select("id", F.when(real & (F.col("phi") > 0), 1 / n[0]).otherwise(0.0).alias("a"), F.when(real & (F.col("gamma") > 0), 1 / n[1]).otherwise(0.0).alias("h"), F.lit(0.0).alias("delta"))

    relay = "id < 0" if role_swap else "false"  # a relay passes hub mass on as hub mass, authority mass likewise

    def flow(e: DataFrame, s: DataFrame, of: str, name: str, other: str) -> DataFrame:
        sent = s.selectExpr("id as __s", f"{of} as __m").hint("shuffle_hash")
        return e.join(sent, F.expr("src = __s")).selectExpr("dst as id", f"__m * w as {name}", f"0D as {other}")

    def step(s: DataFrame, totals: dict) -> DataFrame:
        flows = flow(ahead, s, "h", "f", "b").unionByName(flow(back, s, "a", "b", "f"))
        got = flows.groupBy("id").agg(F.expr("sum(f) as f"), F.expr("sum(b) as b"))
        keep = f"if(id < 0, 0D, {lazy!r}D)"
        na, nh = (f"{keep} * {x} + (1D - {keep}) * coalesce(if({relay}, {own}, {free}), 0D)" for x, own, free in (("a", "b", "f"), ("h", "f", "b")))
        return s.drop("delta").join(got, "id", "left").selectExpr("id", f"{na} as a", f"{nh} as h", f"abs({na} - a) + abs({nh} - h) as delta")

    last, report = run(s, step, {"a": F.col("a")}, tol, max_iter, "chain", k)
    report.touched = 2 * edges + c.nodes.count()
    a, total = last.agg(F.sum(F.when(real, F.col("a"))), F.sum("a")).first()
    report.beta = a / total if total else 1.0
    return RankResult(_scaled(last), report)


@tidy
def salsa_exact(g: Graph) -> DataFrame:
    """Closed form (id, authority, hub): in- and out-degrees, scaled within each component of the support.

    The support links each hub copy to each authority copy that a link joins. Every component keeps the mass that the
    uniform start gives it: its share of all nodes with in-links (authorities) and with out-links (hubs). The lazy
    joint walk only averages the two within a component, as they swap in every step.
    """
    d = degrees(g)
    e = (decompress(g) if isinstance(g, RelayGraph) else g.edges).select((F.col("src") * 2).alias("a"), (F.col("dst") * 2 + 1).alias("b"))
    comp = connected_components(e)
    side = lambda odd, c: comp.filter(F.pmod("id", F.lit(2)) == odd).select(F.floor(F.col("id") / 2).cast("long").alias("id"), F.col("component").alias(c))
    rows = materialize(d.join(side(1, "ca"), "id", "left").join(side(0, "ch"), "id", "left"), "support")
    n_a, n_h = (float(x or 1) for x in rows.agg(F.count("ca"), F.count("ch")).first())
    own = rows.select(F.explode(F.array(F.struct(F.col("ca").alias("c"), (1 / F.lit(n_a)).alias("m"), F.col("indeg").alias("e")), F.struct(F.col("ch").alias("c"), (1 / F.lit(n_h)).alias("m"), F.lit(0).cast("long").alias("e")))).alias("r")).select("r.*").filter("c is not null")
    mass = materialize(own.groupBy("c").agg((F.sum("m") / 2).alias("m"), F.sum("e").alias("e")), "mass")
    part = lambda c, deg, name: rows.join(mass, F.col(c) == F.col("c")).select("id", (F.col("m") * F.col(deg) / F.col("e")).alias(name))
    out = d.select("id").join(part("ca", "indeg", "authority"), "id", "left").join(part("ch", "outdeg", "hub"), "id", "left")
    return out.select("id", F.coalesce("authority", F.lit(0.0)).alias("authority"), F.coalesce("hub", F.lit(0.0)).alias("hub"))
