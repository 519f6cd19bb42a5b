"""Random walks, local PageRank by pushing, and communities by sweeping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ids import dense_index, running_sums
from ..iterate import run
from ..linalg.layout import prepare
from ..linalg.spmv import as_operator, sparse
from ..model import Graph, GroupGraph, LinkGraph, RelayGraph, degrees, node_ids
from ..storage import materialize, materialize_with, tidy


@tidy
def walk_distribution(g: Graph, start: DataFrame, steps: int, dangling: str = "drop") -> DataFrame:
    """(id, x) after ``steps`` uniform steps along links from ``start`` (id, x); mass at nodes without links is lost,
    or stays there with dangling='self'."""
    if dangling not in ("drop", "self"):
        raise ValueError("dangling must be drop or self")
    op, lay = as_operator(g), prepare(g, "out")
    s = op.full(start).join(degrees(g).select("id", "outdeg"), "id")

    def step(s: DataFrame, totals: dict) -> DataFrame:
        y = op.t(s.filter("outdeg > 0 and x <> 0").select("id", (F.col("x") / F.col("outdeg")).alias("y")))
        own = F.when(F.col("outdeg") == 0, F.col("x")).otherwise(0.0) if dangling == "self" else F.lit(0.0)
        return s.join(y, "id", "left").select("id", (F.coalesce("y", F.lit(0.0)) + own).alias("x"), "outdeg", F.lit(1.0).alias("delta"))

    return run(s.select("id", "x", "outdeg", F.lit(1.0).alias("delta")), step, {}, 0.0, steps, "walk", lay.buckets)[0].select("id", "x")


def ppr_push(g: Graph, seeds: DataFrame, alpha: float = 0.15, eps: float = 1e-4, max_rounds: int = 100_000) -> tuple[DataFrame, int]:
    """Approximate personalised PageRank (id, p) by pushing residuals above eps * out-degree, all at once in a round.

    Returns the rows and the number of edges' sources touched; the error of a node is at most eps times its degree.
    """
    d = materialize(degrees(g).select("id", "outdeg"), "degrees")
    s, touched = _push(g, _seeded(seeds, d), d, alpha, eps, max_rounds)
    return s.select("id", "p"), touched


def _seeded(seeds: DataFrame, d: DataFrame) -> DataFrame:
    return materialize(seeds.select("id", F.lit(0.0).alias("p"), F.col("x").alias("r")).join(d, "id"), "push")


def _push(g: Graph, s: DataFrame, d: DataFrame, alpha: float, eps: float, max_rounds: int = 100_000) -> tuple[DataFrame, int]:
    """Push from the state ``s`` (id, p, r, outdeg) until no residual is above eps * out-degree. Each round settles at least alpha * eps."""
    hot = F.col("r") > eps * F.greatest("outdeg", F.lit(1))
    n, touched = s.filter(hot).count(), 0
    for _ in range(max_rounds):
        if not n:
            return s, touched
        sent = s.withColumn("hot", hot)
        got = sparse(g, sent.filter("hot and outdeg > 0").select("id", ((1 - alpha) * F.col("r") / F.col("outdeg")).alias("m")))
        kept = sent.select("id", F.when(F.col("hot"), F.col("p") + alpha * F.col("r")).otherwise(F.col("p")).alias("p"), F.when(F.col("hot"), 0.0).otherwise(F.col("r")).alias("r"))
        parts = kept.unionByName(got.select("id", F.lit(0.0).alias("p"), F.col("m").alias("r")))
        s, seen = materialize_with(parts.groupBy("id").agg(F.sum("p").alias("p"), F.sum("r").alias("r")).join(d, "id"), "push", hot=F.count_if(hot))
        n, touched = seen["hot"], touched + n
    if n:
        raise RuntimeError(f"residuals above the threshold are left after {max_rounds} rounds")
    return s, touched


def sweep(g: Graph, scores: DataFrame) -> DataFrame:
    """(id, place, cut, volume, conductance; null for the whole graph) of each prefix by score / degree on a symmetric graph."""
    d = degrees(g).select("id", "outdeg")
    return prefixes(g, scores.join(d, "id").filter("p > 0 and outdeg > 0").select("id", (-F.col("p") / F.col("outdeg")).alias("key")))


def prefixes(g: Graph, keys: DataFrame) -> DataFrame:
    """As ``sweep``, for the prefixes of ``keys`` (id, key), least key first and ties by id."""
    d = degrees(g).select("id", "outdeg")
    total = d.agg(F.sum("outdeg")).first()[0] or 0
    ranked = materialize(dense_index(keys.join(d, "id").select("id", "key", "outdeg"), ["key", "id"], "place", 1).select("id", "place", "outdeg"), "sweep")
    closed = _closed(g, ranked).groupBy("place").agg(F.sum("n").alias("n"))
    rows = ranked.join(closed, "place", "left").select("id", "place", "outdeg", F.coalesce("n", F.lit(0)).alias("n"))
    out = running_sums(rows, ["place"], {"volume": "outdeg", "inside": "n"}).withColumn("cut", F.col("volume") - F.col("inside"))
    return out.select("id", "place", "cut", "volume", F.try_divide("cut", F.least(F.col("volume"), F.lit(total) - F.col("volume"))).alias("conductance"))


def _closed(g: Graph, ranked: DataFrame) -> DataFrame:
    """(place, n): links among the nodes of ``ranked`` (id, place), counted at the later of their ends; places may repeat.

    The links over a relay that only real nodes surround are counted by running sums over its members' places.
    """
    from ..compress.engine import decompress

    flat = isinstance(g, RelayGraph) and g.levels_out <= 1
    edges = g.edges.filter("src >= 0 and dst >= 0") if flat else g.edges if isinstance(g, LinkGraph) else decompress(g)
    inner = edges.join(ranked.select(F.col("id").alias("src"), F.col("place").alias("a")), "src").join(ranked.select(F.col("id").alias("dst"), F.col("place").alias("b")), "dst")
    closed = inner.groupBy(F.greatest("a", "b").alias("place")).agg(F.count("*").alias("n"))
    if not flat or not g.levels_out:
        return closed
    side = lambda relay, end, s: g.edges.filter(F.col(relay) < 0).select(F.col(relay).alias("vid"), F.col(end).alias("id"), F.lit(s).alias("s"), F.lit(1 - s).alias("t"))
    rows = side("dst", "src", 1).unionByName(side("src", "dst", 0)).join(ranked.select("id", "place"), "id").select("vid", "place", "s", "t")
    sums = materialize(running_sums(rows, ["vid", "place"], {"up_s": "s", "up_t": "t"}), "sums")
    start = sums.groupBy("vid").agg(F.min(F.col("up_s") - F.col("s")).alias("no_s"), F.min(F.col("up_t") - F.col("t")).alias("no_t"))
    before = F.when(F.col("s") == 1, F.col("up_t") - F.col("no_t")).otherwise(F.col("up_s") - F.col("no_s"))
    return closed.unionByName(sums.join(start, "vid").select("place", before.alias("n")))


def community(g: Graph, seed: int, alpha: float = 0.15, eps: float = 1e-4, rest: float = 1e-3) -> tuple[DataFrame, float]:
    """The prefix of least conductance around a seed: (rows (id), conductance).

    ``eps`` is the first threshold only. It is halved until all that the seed reaches is ranked, or ranked nodes hold
    over half of the links; then until halving keeps the set and at most ``rest`` of the mass is not pushed. A set
    without links to others (conductance 0) ends the search, as no other prefix is as good.
    """
    from ..compress.engine import compress, decompress

    if isinstance(g, GroupGraph):
        g = compress(g, 1)
    elif isinstance(g, RelayGraph):
        g = LinkGraph(materialize(decompress(g), "edges"), node_ids(g))
    d = materialize(degrees(g).select("id", "outdeg"), "degrees")
    total = d.agg(F.sum("outdeg")).first()[0] or 0
    s, last = _seeded(g.edges.sparkSession.createDataFrame([(seed, 1.0)], "id long, x double"), d), None
    while True:
        s, _ = _push(g, s, d, alpha, eps)
        at = s.filter("outdeg > 0").agg(F.sum("r").alias("rest"), F.max(F.col("r") / F.col("outdeg")).alias("top"), F.count_if(F.expr("p = 0")).alias("open"), F.sum(F.when(F.col("p") > 0, F.col("outdeg"))).alias("volume")).first()
        if at.rest is None:  # the seed has no links or is no node
            return s.select("id").limit(0), 1.0
        if at.open and not at.top:
            raise RuntimeError("residuals have become too small for a double before all nodes were ranked")
        if not at.open or 2 * (at.volume or 0) > total:
            swept = materialize(sweep(g, s.select("id", "p")), "swept")
            best = swept.filter("conductance is not null").orderBy("conductance", "place").first()
            found = swept.filter(F.col("place") <= (best.place if best else 0)).select("id")
            value = float(best.conductance) if best else 1.0
            now = (value, *found.agg(F.count("*"), F.sum(F.xxhash64("id").cast("decimal(38,0)"))).first())
            if value == 0 or (now == last and at.rest <= rest):
                return found, value
            last = now
        eps /= 2
        while eps >= at.top > 0:  # nothing to push yet
            eps /= 2
