"""The paper-style experiment workloads: one report row per graph, method and measure."""

from __future__ import annotations

import time
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .compress.engine import at_phase, compress
from .ids import dense_index
from .measure.measures import compare, sketch_error, speedup, stats, storage, touches
from .linalg.vectors import dot
from .model import LinkGraph, degrees, node_ids
from .rank.hits import focused_graph, hits
from .rank.pagerank import pagerank
from .rank.salsa import salsa
from .reach.reach import bfs, components, maximal_matching, min_cut_bound, neighbourhood_exact, neighbourhood_hll, neighbourhood_sketch
from .sources.graphs import PAIRS, graph, replicate
from .spectral.power import dense_subgraph, eigenvectors, laplacian_vectors, propagate_labels, singular_vectors, spectral_partition
from .walk.walks import community, ppr_push, walk_distribution

SCHEMA = "workload string, graph string, method string, measure string, value double"


def _rows(spark: SparkSession, workload: str, got: list[tuple[str, str, str, float]]) -> DataFrame:
    return spark.createDataFrame([(workload, a, b, c, float(d)) for a, b, c, d in got], SCHEMA)


def named(spark, folder, name: str) -> LinkGraph:
    """The graph of that name; ``name*times`` means so many disjoint copies."""
    base, _, times = name.partition("*")
    g = graph(spark, folder, base)
    return replicate(g, int(times)) if times else g


def each(f, spark, folder, names, **options) -> DataFrame:
    """The rows of ``f`` for each graph, one after the other."""
    return reduce(DataFrame.unionByName, [f(spark, folder, name=n, **options) for n in names])


def both(spark, folder, name: str, phases: int) -> list:
    """The graph, plain and compressed."""
    g = named(spark, folder, name)
    return [("plain", g), ("relay", compress(g, phases))]


def timed(f, *args, **options):
    """The result of ``f``, whose lazy rows are counted, and its seconds."""
    start = time.monotonic()
    out = f(*args, **options)
    if isinstance(out, DataFrame):
        out.write.format("noop").mode("overwrite").save()
    return out, time.monotonic() - start


def sizes(spark, folder, names=("web", "nav", "market"), phases=8) -> DataFrame:
    """Sizes and ratios, and edges left after each phase."""
    out = []
    for n in names:
        g = named(spark, folder, n)
        c = compress(g, phases)
        out += [(n, "compressor", k, v) for k, v in stats(g, c).items()]
        out += [(n, "compressor", f"edges_after_{x['phase']}", x["edges_after"]) for x in c.log]
    return _rows(spark, "sizes", out)


def ranking(spark, folder, name="web", method="pagerank", phases=5, tol=1e-6, max_iter=200, skewed=False) -> DataFrame:
    """Uncompressed, black box and chain: iterations, seconds, speed-up by total time, touches, barriers, agreement.

    ``skewed``: jumps fall with the id, as uniform ones are stationary already on regular graphs.
    """
    g = named(spark, folder, name)
    c = compress(g, phases)
    f = {"pagerank": pagerank, "salsa": salsa}[method]
    f = partial(f, jump=g.nodes.select("id", (1.0 / (F.col("id") + 1)).alias("x"))) if skewed and method == "pagerank" else f
    runs = {"plain": f(g, tol=tol, max_iter=max_iter), "blackbox": f(c, method="blackbox", tol=tol, max_iter=max_iter), "chain": f(c, method="chain", tol=tol, max_iter=max_iter)}
    score, out = "score" if method == "pagerank" else "authority", []
    for k, r in runs.items():
        same = compare(runs["plain"].scores, r.scores, score=score)
        out += [(name, k, m, v) for m, v in (("iterations", r.report.iterations), ("sec_per_iter", r.report.sec_per_iter), ("seconds", r.report.seconds), ("speedup", speedup(runs["plain"].report, r.report)), ("barriers", r.report.syncs_per_iter), ("touched", touches(g if k == "plain" else c)), ("beta", r.beta), ("bits_lost", r.bits_lost), ("l1", same["l1"]), ("overlap", same["overlap"]))]
    if method == "salsa":
        out += [(name, "storage", k, v) for k, v in storage(g, c).items()]
    return _rows(spark, method, out)


def precision(spark, folder, name="web", phases=4, tol=1e-6, max_iter=200) -> DataFrame:
    """The chain's scaling constant and iterations by phase, with its bound 2^-phase."""
    c, out = compress(named(spark, folder, name), phases), []
    for p in range(max(x["phase"] for x in c.log) + 1):
        for k, f in (("pagerank", pagerank), ("salsa", salsa)):
            r = f(at_phase(c, p), method="chain", tol=tol, max_iter=max_iter)
            out += [(name, k, f"beta_{p}", r.beta), (name, k, f"bound_{p}", 2.0**-p), (name, k, f"iterations_{p}", r.report.iterations)]
    return _rows(spark, "precision", out)


def hubs(spark, folder, name="web", phases=5, steps=10) -> DataFrame:
    """HITS on both graphs, by fixed steps."""
    g = named(spark, folder, name)
    c = compress(g, phases)
    a, b = hits(g, 0.0, steps), hits(c, 0.0, steps)
    same = compare(a.scores, b.scores, score="authority")
    return _rows(spark, "hits", [(name, k, m, v) for k, r in (("plain", a), ("blackbox", b)) for m, v in (("sec_per_iter", r.report.sec_per_iter), ("l1", same["l1"] if k != "plain" else 0.0))])


def copies(spark, folder, name="web", times=20, phases=5, steps=3, method="pagerank") -> DataFrame:
    """Seconds per step of the three methods on ``times`` disjoint copies of a graph."""
    g = replicate(graph(spark, folder, name), times)
    c, f = compress(g, phases), {"pagerank": pagerank, "salsa": salsa}[method]
    runs = {"plain": f(g, tol=0.0, max_iter=steps), "blackbox": f(c, method="blackbox", tol=0.0, max_iter=steps), "chain": f(c, method="chain", tol=0.0, max_iter=steps)}
    return _rows(spark, "copies", [(f"{name}x{times}", k, m, v) for k, r in runs.items() for m, v in (("sec_per_iter", r.report.sec_per_iter), ("touched", touches(g if k == "plain" else c)))])


def sketches(spark, folder, name="web", phases=5, hops=2, sizes=(8, 32)) -> DataFrame:
    """Error of neighbourhood sketches by number of copies, and of Spark's own sketch."""
    g = named(spark, folder, name)
    c, exact, out = compress(g, phases), neighbourhood_exact(g, hops), []
    for n in sizes:
        out += [(name, f"bits_{n}", k, v) for k, v in sketch_error(neighbourhood_sketch(c, hops, n), exact).items()]
    out += [(name, "hll", k, v) for k, v in sketch_error(neighbourhood_hll(g, hops), exact).items()]
    return _rows(spark, "sketches", out)


def layouts(spark, folder, names=("web", "site", "cluster"), phases=5) -> DataFrame:
    """Gap-coded bytes of each layout, bits an edge, and the share of the path counts."""
    out = []
    for n in names:
        g = named(spark, folder, n)
        out += [(n, "layout", k, v) for k, v in storage(g, compress(g, phases)).items()]
    return _rows(spark, "layouts", out)


def walk_report(spark, folder, name="web", phases=5, steps=(3, 10)) -> DataFrame:
    """Uniform walks from the five smallest ids, on both graphs: mass, seconds, touches, largest difference."""
    out, first = [], {}
    for k, g in both(spark, folder, name, phases):
        start = g.nodes.filter("id >= 0").orderBy("id").limit(5).select("id", F.lit(0.2).alias("x"))
        for n in steps:
            x, seconds = timed(walk_distribution, g, start, n)
            first.setdefault(n, x)
            gap = first[n].withColumnRenamed("x", "a").join(x, "id", "full").agg(F.max(F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("x", F.lit(0.0))))).first()[0]
            out += [(name, k, f"{m}_{n}", v) for m, v in (("mass", x.agg(F.sum("x")).first()[0] or 0.0), ("seconds", seconds), ("touched", n * touches(g)), ("linf", gap or 0.0))]
    return _rows(spark, "walks", out)


def vector_labels(spark, folder, g: LinkGraph) -> DataFrame:
    """(id, label) of the vectors behind the graph ``cluster``."""
    rows = spark.read.parquet(f"{folder}/embeddings.parquet").filter("label is not null").select(F.concat(F.lit("v"), F.col("vec_id").cast("string")).alias("ext"), F.col("label").cast("string").alias("label"))
    return g.nodes.join(rows, "ext").select("id", "label")


def purity(parts: DataFrame, labels: DataFrame) -> float:
    """Share of the nodes that carry the most frequent label of their part."""
    n = parts.join(labels, "id").groupBy("side", "label").agg(F.count("*").alias("n"))
    best = n.groupBy("side").agg(F.max("n").alias("best"), F.sum("n").alias("all")).agg(F.sum("best"), F.sum("all")).first()
    return (best[0] or 0) / max(best[1] or 0, 1)


def spectra(spark, folder, name="site", phases=5, tol=1e-4, max_iter=100, parts=10) -> DataFrame:
    """First eigenvalue and second Laplacian value with residuals, and the purity of a partition where labels are known."""
    out, plain = [], None
    for k, g in both(spark, folder, name, phases):
        plain = plain or g
        for m, f in (("eigen", eigenvectors), ("laplacian", laplacian_vectors)):
            r, seconds = timed(f, g, 1, tol, max_iter)
            out += [(name, k, f"{m}_{x}", v) for x, v in (("value", r.values[0]), ("residual", r.residuals[0]), ("iterations", r.iterations), ("converged", r.converged), ("seconds", seconds), ("norm", dot(r.vectors[0], r.vectors[0])))]
        cut = spectral_partition(g, "median", tol, max_iter, parts if name == "cluster" else 2)
        out.append((name, k, "largest_part", cut.groupBy("side").count().agg(F.max("count")).first()[0] or 0))
        if name == "cluster":
            out.append((name, k, "purity", purity(cut, vector_labels(spark, folder, plain))))
    return _rows(spark, "spectra", out)


def label_report(spark, folder, name="cluster", phases=5, steps=10, kept=10) -> DataFrame:
    """Labels spread from one in ``kept`` labelled nodes: accuracy on the others, and nodes where both graphs differ.

    ``doclines`` takes the quality of documents, the other graphs the labels of vectors.
    """
    out, known, plain = [], None, None
    for k, g in both(spark, folder, name, phases):
        if known is None:
            if name == "doclines":
                rows = spark.read.parquet(f"{folder}/labels.parquet").select(F.concat(F.lit("d"), F.col("doc_id").cast("string")).alias("ext"), F.col("quality").cast("string").alias("label"))
                known = g.nodes.join(rows, "ext").filter("label is not null").select("id", "label")
            else:
                known = vector_labels(spark, folder, g)
        seed = F.pmod(F.xxhash64("id"), F.lit(kept)) == 0
        got, seconds = timed(propagate_labels, g, known.filter(seed), 0.5, steps)
        plain = plain if plain is not None else got
        right = known.filter(~seed).join(got.select("id", F.col("label").alias("found")), "id", "left")
        n = right.agg(F.count_if(F.col("label") == F.col("found")), F.count("*"), F.count("found")).first()
        apart = plain.select("id", F.col("label").alias("a")).join(got, "id", "full").filter(~F.col("a").eqNullSafe(F.col("label"))).count()
        out += [(name, k, m, v) for m, v in (("accuracy", n[0] / max(n[1], 1)), ("reached", n[2] / max(n[1], 1)), ("apart", apart), ("seconds", seconds))]
    return _rows(spark, "labels", out)


def dense(spark, folder, name="trade", phases=5, tol=1e-4, max_iter=100) -> DataFrame:
    """First singular value with its residual, and the densest pair of node sets, on both graphs."""
    out = []
    for k, g in both(spark, folder, name, phases):
        s, seconds = timed(singular_vectors, g, 1, tol, max_iter)
        found, more = timed(dense_subgraph, g, tol, max_iter)
        out += [(name, k, m, v) for m, v in (("sigma", s.values[0]), ("residual", s.residuals[0]), ("converged", s.converged), ("seconds", seconds), ("density", found[0]), ("sources", found[1]), ("targets", found[2]), ("dense_seconds", more))]
    return _rows(spark, "dense", out)


def local(spark, folder, name="site", phases=5, eps=1e-4) -> DataFrame:
    """Pushing from the node with id 0: mass, support and nodes touched on both graphs, and their largest difference.

    On symmetric graphs also the community around the node, and the share of it in the node's component.
    """
    out, first = [], None
    for k, g in both(spark, folder, name, phases):
        seed = spark.createDataFrame([(0, 1.0)], "id long, x double")
        (p, touched), seconds = timed(ppr_push, g, seed, 0.15, eps)
        first = first if first is not None else p
        gap = first.withColumnRenamed("p", "a").join(p, "id", "full").agg(F.max(F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("p", F.lit(0.0))))).first()[0]
        n = p.filter("p > 0").join(degrees(g), "id").agg(F.sum("p"), F.count("*"), F.sum("outdeg")).first()
        out += [(name, k, m, v) for m, v in (("mass", n[0] or 0.0), ("support", n[1]), ("volume", n[2] or 0), ("touched", touched), ("linf", gap or 0.0), ("seconds", seconds))]
        if k == "plain" and g.is_symmetric():
            (rows, value), seconds = timed(community, g, 0)
            whole = components(g)
            mine = whole.join(whole.filter("id = 0").select("component"), "component")
            size = rows.count()
            out += [(name, k, m, v) for m, v in (("community", size), ("conductance", value), ("in_component", rows.join(mine, "id", "left_semi").count() / max(size, 1)), ("community_seconds", seconds))]
    return _rows(spark, "local", out)


def paths(spark, folder, name="web", phases=5) -> DataFrame:
    """Hops from the node with id 0 and weak components on both graphs (with the rows that differ), the matching, and
    the bound of the connectivity."""
    out, first = [], {}
    for k, g in both(spark, folder, name, phases):
        start = node_ids(g).filter("id = 0").select("id")
        for m, f in (("hops", lambda g, start=start: bfs(g, start)), ("component", components)):
            rows, seconds = timed(f, g)
            first.setdefault(m, rows)
            n = rows.agg(F.count("*"), F.max(m), F.count_distinct(m)).first()
            out += [(name, k, f"{m}_{x}", v) for x, v in (("rows", n[0]), ("distinct", n[2]), ("most", n[1] or 0), ("apart", first[m].exceptAll(rows).count() + rows.exceptAll(first[m]).count()), ("seconds", seconds))]
        out.append((name, k, "least_degree", min_cut_bound(g)))
        if k == "plain":
            taken, seconds = timed(maximal_matching, g)
            out += [(name, k, "matching", taken.count()), (name, k, "matching_seconds", seconds)]
    return _rows(spark, "paths", out)


def focused(spark, folder, name="web", root=200, steps=10) -> DataFrame:
    """HITS on the graph around the first ``root`` nodes in the order of a hash."""
    g = named(spark, folder, name)
    near = focused_graph(g, dense_index(g.nodes.select("id", F.xxhash64("id").alias("h")), ["h", "id"], "place", 1).filter(F.col("place") <= root).select("id"))
    r = hits(near, 0.0, steps)
    return _rows(spark, "focused", [(name, "plain", m, v) for m, v in (("nodes", near.nodes.count()), ("edges", near.edges.count()), ("sec_per_iter", r.report.sec_per_iter))])


ALL = tuple(PAIRS)
FULL = {"phases": 8, "tol": 1e-8, "max_iter": 400}


def larger(spark, folder, names=("nav", "site", "cluster", "web*50"), **options) -> DataFrame:
    """Rankings of several graphs; jumps are skewed where uniform ones are stationary."""
    return reduce(DataFrame.unionByName, [ranking(spark, folder, name=n, skewed=n in ("site", "cluster"), **options) for n in names])


def inflation(spark, folder, names=("web", "nav", "trade"), phases=8, tol=1e-8, max_iter=400) -> DataFrame:
    """Iterations of the chain by phase, beside those of the plain graph."""
    rows = [_rows(spark, "inflation", [(n, "plain", "iterations", pagerank(named(spark, folder, n), tol=tol, max_iter=max_iter).report.iterations)]) for n in names]
    return reduce(DataFrame.unionByName, [*rows, each(precision, spark, folder, names, phases=phases, tol=tol, max_iter=max_iter)])


def neighbourhoods(spark, folder, names=("web", "userkey", "trade"), hops=(1, 2, 3), **options) -> DataFrame:
    return reduce(DataFrame.unionByName, [each(sketches, spark, folder, names, hops=h, **options).withColumn("measure", F.concat(F.lit(f"hops_{h}_"), "measure")) for h in hops])


def hub_report(spark, folder, names=("web", "trade"), **options) -> DataFrame:
    return each(hubs, spark, folder, names, **options).unionByName(focused(spark, folder))


def over(f, *names, **defaults):
    """``f`` for each of ``names``, which options may replace."""
    return lambda spark, folder, names=names, **options: each(f, spark, folder, names, **(defaults | options))


#: The experiments by number, with their graphs and settings; options replace them.
WORKLOADS = {
    "sizes": sizes, "ranking": ranking, "precision": precision, "hubs": hubs, "copies": copies, "sketches": sketches, "layouts": layouts,
    "walks": walk_report, "spectra": spectra, "labels": label_report, "dense": dense, "local": local, "paths": paths, "focused": focused,
    "W1": partial(sizes, names=ALL), "W2": partial(ranking, **FULL), "W3": partial(larger, **FULL), "W4": partial(ranking, method="salsa", **FULL),
    "W5": over(ranking, "cluster", "trade", "web*50", method="salsa", **FULL), "W6": over(precision, *ALL, **FULL), "W7": inflation,
    "W8": over(ranking, "web", "cluster", **FULL), "W9": over(ranking, "nav", "market", **FULL), "W10": partial(sizes, names=ALL),
    "W11": layouts, "W12": layouts, "W13": over(walk_report, "transit", "web"), "W14": over(spectra, "site", "copurchase", "cluster"),
    "W15": over(label_report, "doclines", "cluster"), "W16": over(dense, "trade", "userkey", "nav"), "W17": neighbourhoods,
    "W18": over(local, "web", "site", "cluster"), "W19": over(paths, "web", "market", "trade", "region_tree"), "W20": hub_report,
}


def run_workload(spark: SparkSession, folder: str, name: str, **options) -> DataFrame:
    return WORKLOADS[name](spark, folder, **options)
