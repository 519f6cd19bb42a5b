"""Queries of the library and their DuckDB equivalents.

Oracles compute on the original graphs, so each comparison tests compression and method together.
"""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .compress import cliques, engine, gaps, store
from .compress.validate import validate
from .iterate import settled
from .linalg.spmv import as_operator, explain_levels, relay_spmv, sparse, spmv
from .measure.measures import sketch_error
from .model import GroupGraph, LinkGraph, RelayGraph, degrees, link_count
from .rank.hits import focused_graph, hits
from .rank.pagerank import pagerank
from .rank.salsa import salsa, salsa_exact
from .reach import reach
from .sources import graphs
from .spectral import power
from .storage import shared_dir
from .streaming import edges as stream
from .walk import walks

#: Graphs are built and compressed once for each session and folder.
_MADE: dict = {}


def _once(spark: SparkSession, make, *key):
    k = (spark.sparkContext.applicationId, *key)
    if k not in _MADE:
        _MADE[k] = make()
    return _MADE[k]


def plain(spark: SparkSession, folder: str, name: str) -> LinkGraph:
    return _once(spark, lambda: graphs.graph(spark, folder, name), folder, name)


def relay(spark: SparkSession, folder: str, name: str, phases: int = 3) -> RelayGraph:
    return _once(spark, lambda: engine.compress(plain(spark, folder, name), phases), folder, name, phases)


def _r(col: str, digits: int = 8):
    return F.round(col, digits).alias(col)


# --- SQL pieces -----------------------------------------------------------------------------------------------------

HREF = "regexp_extract_all(html, '<a\\s+[^>]*href=\"([^\"]*)\"', 1)"
NAV = f"SELECT 'p' || page_id AS src, 't' || href AS dst, page_id, href FROM (SELECT page_id, unnest({HREF}) AS href FROM pages)"
HOSTS = "SELECT 'p' || page_id AS page, regexp_extract(url, '^[a-z]+://([^/:?#]*)', 1) AS host FROM pages"
SITE = f"SELECT a.page AS src, b.page AS dst FROM ({HOSTS}) a JOIN ({HOSTS}) b ON a.host = b.host"
PAIRS = {
    "nav": f"SELECT src, dst FROM ({NAV})",
    "site": SITE,
    "web": f"SELECT src, dst FROM ({NAV}) UNION ALL {SITE} UNION ALL SELECT 't' || href, 'p' || page_id FROM (SELECT href, page_id, row_number() OVER (PARTITION BY href ORDER BY page_id) AS n FROM (SELECT DISTINCT href, page_id FROM ({NAV}))) WHERE n <= 3",
    "market": "SELECT 'c' || c_custkey AS src, 's' || s_suppkey AS dst FROM customer JOIN supplier ON c_nationkey = s_nationkey",
    "trade": "SELECT 'c' || o_custkey AS src, 's' || l_suppkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "copurchase": "SELECT 'p' || a.l_partkey AS src, 'p' || b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey",
    "orderpart": "SELECT 'o' || l_orderkey AS src, 'p' || l_partkey AS dst FROM lineitem",
    "supplied": "SELECT 's' || l_suppkey AS src, 'p' || l_partkey AS dst FROM lineitem",
    "userkey": "SELECT 'u' || user_id AS src, 'k' || json_extract_string(props, '$.k') AS dst FROM events",
    "transit": "SELECT 'k' || k AS src, 'k' || nk AS dst FROM (SELECT k, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nk FROM (SELECT user_id, ts, event_id, json_extract_string(props, '$.k') AS k FROM events)) WHERE nk IS NOT NULL",
    "doclines": "SELECT 'd' || doc_id AS src, 'l' || line AS dst FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE line <> ''",
    "cluster": "SELECT 'v' || a.vec_id AS src, 'v' || b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.label = b.label",
    "reply": "SELECT 'm' || a.conv_id || ':' || a.turn AS src, 'm' || b.conv_id || ':' || b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    "region_tree": "SELECT 'r' || r_regionkey AS src, 'n' || n_nationkey AS dst FROM region JOIN nation ON r_regionkey = n_regionkey UNION ALL SELECT 'n' || c_nationkey, 'c' || c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT 'n' || s_nationkey, 's' || s_suppkey FROM supplier JOIN nation ON s_nationkey = n_nationkey",
}


def links_sql(name: str) -> str:
    return f"SELECT DISTINCT src, dst FROM ({PAIRS[name]}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst"


def with_graph(name: str) -> str:
    """Common tables: v (id, ext), e (src, dst), d (id, outdeg, indeg)."""
    return f"""p AS MATERIALIZED ({links_sql(name)}),
v AS MATERIALIZED (SELECT row_number() OVER (ORDER BY ext) - 1 AS id, ext FROM (SELECT src AS ext FROM p UNION SELECT dst FROM p)),
e AS MATERIALIZED (SELECT a.id AS src, b.id AS dst FROM p JOIN v a ON p.src = a.ext JOIN v b ON p.dst = b.ext),
d AS MATERIALIZED (SELECT id, coalesce(o, 0) AS outdeg, coalesce(i, 0) AS indeg FROM v LEFT JOIN (SELECT src AS id, count(*) AS o FROM e GROUP BY 1) USING (id) LEFT JOIN (SELECT dst AS id, count(*) AS i FROM e GROUP BY 1) USING (id))"""


def pagerank_sql(name: str, steps: int, digits: int, jump: str = "1.0 / (SELECT count(*) FROM v)", alpha: float = 0.15) -> str:
    s = [f"j AS MATERIALIZED (SELECT id, {jump} AS j FROM v)", "x0 AS MATERIALIZED (SELECT id, j AS x FROM j)"]
    for k in range(1, steps + 1):
        o = f"x{k - 1}"
        s.append(f"x{k} AS MATERIALIZED (SELECT j.id, {1 - alpha} * (coalesce(y, 0) + (SELECT coalesce(sum(x), 0) FROM {o} JOIN d USING (id) WHERE outdeg = 0) * j) + {alpha} * j AS x FROM j LEFT JOIN (SELECT e.dst AS id, sum({o}.x / d.outdeg) AS y FROM e JOIN {o} ON e.src = {o}.id JOIN d ON d.id = e.src GROUP BY 1) USING (id))")
    return f"WITH {with_graph(name)},\n" + ",\n".join(s) + f"\nSELECT id, round(x, {digits}) AS score FROM x{steps}"


def walk_sql(name: str, steps: int) -> str:
    s = ["x0 AS (SELECT id, CASE WHEN id < 5 THEN 0.2 ELSE 0.0 END::DOUBLE AS x FROM v)"]
    for k in range(1, steps + 1):
        s.append(f"x{k} AS MATERIALIZED (SELECT v.id, coalesce(y, 0) AS x FROM v LEFT JOIN (SELECT e.dst AS id, sum(x{k - 1}.x / d.outdeg) AS y FROM e JOIN x{k - 1} ON e.src = x{k - 1}.id JOIN d ON d.id = e.src GROUP BY 1) USING (id))")
    return f"WITH {with_graph(name)},\n" + ",\n".join(s) + f"\nSELECT id, round(x, 8) AS x FROM x{steps}"


def hits_sql(name: str, steps: int) -> str:
    s = ["h0 AS (SELECT id, 1.0::DOUBLE AS h FROM v)"]
    for k in range(1, steps + 1):
        s.append(f"a{k} AS MATERIALIZED (WITH n AS (SELECT dst AS id, sum(h) AS a FROM e JOIN h{k - 1} ON e.src = h{k - 1}.id GROUP BY 1) SELECT id, a / (SELECT sqrt(sum(a * a)) FROM n) AS a FROM n)")
        s.append(f"h{k} AS MATERIALIZED (SELECT src AS id, sum(a) AS h FROM e JOIN a{k} ON e.dst = a{k}.id GROUP BY 1)")
    return f"WITH {with_graph(name)},\n" + ",\n".join(s) + f"\nSELECT v.id, round(coalesce(a, 0), 8) AS authority, round(coalesce(h, 0) / (SELECT sqrt(sum(h * h)) FROM h{steps}), 8) AS hub FROM v LEFT JOIN a{steps} USING (id) LEFT JOIN h{steps} USING (id)"


def sketch_sql(name: str, hops: int, copies: int) -> str:
    bit = lambda i: f"(CASE WHEN b{i} = 0 THEN {1 << 59} ELSE b{i} & -b{i} END) AS w{i}"
    s = [f"k AS (SELECT id, {', '.join(f"('0x' || substr(md5('{i}:' || ext), 1, 15))::BIGINT AS b{i}" for i in range(copies))} FROM v)", f"s0 AS MATERIALIZED (SELECT id, {', '.join(map(bit, range(copies)))} FROM k)"]
    for h in range(1, hops + 1):
        s.append(f"s{h} AS MATERIALIZED (SELECT id, {', '.join(f'bit_or(w{i}) AS w{i}' for i in range(copies))} FROM (SELECT * FROM s{h - 1} UNION ALL SELECT e.src AS id, {', '.join(f'w{i}' for i in range(copies))} FROM e JOIN s{h - 1} ON e.dst = s{h - 1}.id) GROUP BY 1)")
    return f"WITH {with_graph(name)},\n" + ",\n".join(s) + f"\nSELECT id, {', '.join(f'w{i}' for i in range(copies))} FROM s{hops}"


# --- queries --------------------------------------------------------------------------------------------------------


def q_links(s, d, name):
    return graphs.links(s, d, name)


def q_roundtrip(s, d, name):
    return engine.decompress(relay(s, d, name))


def q_at_phase(s, d, name, phase):
    """The graph as it was after an early phase: what it stands for, and its edges as the log has them."""
    c = engine.at_phase(relay(s, d, name), phase)
    back = engine.decompress(c)
    logged = {x["phase"]: x["edges_after"] for x in c.log}[max(x["phase"] for x in c.log)]
    return back.withColumn("as_logged", F.lit(c.edges.count() == logged))


def q_store(s, d, name):
    path = f"{shared_dir(s)}/store-{uuid.uuid4().hex}"
    store.save(relay(s, d, name), path, "gaps")
    return engine.decompress(store.load(s, path))


def q_validate(s, d, name):
    """Every kind of violation that ``validate`` counts, and how many it found."""
    return s.createDataFrame(sorted(validate(relay(s, d, name), plain(s, d, name)).items()), "check string, violations long")


def q_degrees(s, d, name):
    return relay(s, d, name).real.select("id", F.col("gamma").alias("outdeg"), F.col("phi").alias("indeg"))


def _x(g: LinkGraph, name: str = "x") -> DataFrame:
    return g.nodes.select("id", (F.col("id") % 97).alias(name))


def q_multiply(s, d, name, direction, agg, compressed=True):
    g = plain(s, d, name)
    return relay_spmv(relay(s, d, name), _x(g), direction, agg) if compressed else spmv(g, _x(g), direction, agg)


def q_sparse(s, d, name):
    g = plain(s, d, name)
    return sparse(relay(s, d, name), g.nodes.select("id", F.when(F.col("id") < 5, 1).otherwise(0).cast("long").alias("x")))


def q_block(s, d, name):
    g = plain(s, d, name)
    return relay_spmv(relay(s, d, name), g.nodes.select("id", (F.col("id") % 97).alias("x1"), (F.col("id") % 89).alias("x2"))).select("id", "x1", "x2")


def q_walk(s, d, name, steps):
    start = plain(s, d, name).nodes.filter("id < 5").select("id", F.lit(0.2).alias("x"))
    return walks.walk_distribution(relay(s, d, name), start, steps).select("id", _r("x"))


def _pick(s, d, name, compressed):
    return relay(s, d, name) if compressed else plain(s, d, name)


def q_pagerank(s, d, name, steps, compressed):
    return pagerank(_pick(s, d, name, compressed), tol=0.0, max_iter=steps).scores.select("id", _r("score"))


def q_pagerank_chain(s, d, name, norm):
    return settled(pagerank(relay(s, d, name), method="chain", norm=norm, tol=1e-9, max_iter=400)).scores.select("id", _r("score", 6))


def q_ppr(s, d, name, steps):
    seeds = plain(s, d, name).nodes.filter("id < 5").select("id", F.lit(0.2).alias("x"))
    return pagerank(relay(s, d, name), jump=seeds, tol=0.0, max_iter=steps).scores.select("id", _r("score"))


def q_ppr_push(s, d, name):
    seeds = plain(s, d, name).nodes.filter("id < 1").select("id", F.lit(1.0).alias("x"))
    c = relay(s, d, name)
    pushed = walks.ppr_push(c, seeds, eps=1e-4)[0].select("id", "p")
    exact = settled(pagerank(c, jump=seeds, tol=1e-9, max_iter=400, dangling="drop")).scores
    rest = degrees(c).join(exact, "id").join(pushed, "id", "left").withColumn("p", F.coalesce("p", F.lit(0.0)))
    #: Pushing stops with at most eps * degree at each node, so it lacks no more than what these would still bring.
    return rest.select("id", ((F.col("p") <= F.col("score") + 1e-7) & (F.col("score") - F.col("p") <= 1e-4 * F.greatest(F.col("indeg") + F.col("outdeg"), F.lit(1)))).alias("within"))


def q_auto(s, d, name):
    return settled(pagerank(relay(s, d, name), method="auto", tol=1e-9, max_iter=400)).scores.select("id", _r("score", 6))


def q_focused(s, d, name):
    g = focused_graph(relay(s, d, name), plain(s, d, name).nodes.filter("id = 0"), 1, 1_000_000)
    return g.edges.select("src", "dst")


def q_extended(s, d, name):
    """Sums of relays' values, weighted by the real nodes that they lead to: all that passes through any relay's level."""
    c = relay(s, d, name)
    y = relay_spmv(c, _x(plain(s, d, name)), extend=True)
    down = y.filter("id < 0").withColumnRenamed("x", "v").join(c.nodes.select("id", "lambda", "delta"), "id")
    return s.createDataFrame([(down.filter("v < 0 or v > lambda * 96").count(), int(y.filter("id >= 0").agg(F.sum("x")).first()[0]))], "wrong_relays long, total long")


def q_levels(s, d, name):
    c = relay(s, d, name)
    one, three = explain_levels(c), explain_levels(c, close=True)
    return s.createDataFrame([(one["shuffles"] <= one["levels"] + 1, three["shuffles"] <= 3)], "one_a_level boolean, three_closed boolean")


def q_hits(s, d, name, steps, compressed):
    return hits(_pick(s, d, name, compressed), tol=0.0, max_iter=steps).scores.select("id", _r("authority"), _r("hub"))


def q_salsa(s, d, name, method, form="joint"):
    r = settled(salsa(_pick(s, d, name, method != "plain"), method=method, form=form, tol=1e-8, max_iter=400))
    return r.scores.select("id", _r("authority", 6), _r("hub", 6))


def q_salsa_exact(s, d, name):
    return salsa_exact(relay(s, d, name)).select("id", _r("authority"), _r("hub"))


def q_sketch(s, d, name, hops, copies):
    r = reach.neighbourhood_sketch(relay(s, d, name), hops, copies, names=plain(s, d, name).nodes)
    return r.select("id", *[f"w{i}" for i in range(copies)])


def _compact(s, d, name):
    """Where links follow from groups, the groups say them shorter than relays do."""
    g = plain(s, d, name)
    return g if isinstance(g, GroupGraph) else relay(s, d, name)


def q_neighbours(s, d, name, hops):
    return reach.neighbourhood_exact(_compact(s, d, name), hops)


def q_hll(s, d, name, hops, compressed=False):
    r = sketch_error(reach.neighbourhood_hll(_pick(s, d, name, compressed), hops), reach.neighbourhood_exact(plain(s, d, name), hops))
    return s.createDataFrame([(r["mean"] < 0.03, r["p95"] < 0.08)], "mean_small boolean, p95_small boolean")


def q_bfs(s, d, name):
    return reach.bfs(relay(s, d, name), plain(s, d, name).nodes.filter("id = 0")).select("id", F.col("hops").cast("long").alias("hops"))


def q_components(s, d, name, kind):
    return reach.components(_compact(s, d, name), kind)


def q_matching(s, d, name):
    g = plain(s, d, name)
    m = reach.maximal_matching(g)
    used = m.selectExpr("src as id").unionByName(m.selectExpr("dst as id"))
    free = g.edges.join(used.selectExpr("id as src"), "src", "left_anti").join(used.selectExpr("id as dst"), "dst", "left_anti")
    return s.createDataFrame([(used.groupBy("id").count().filter("count > 1").count(), m.join(g.edges, ["src", "dst"], "left_anti").count(), free.count())], "used_twice long, no_links long, can_be_added long")


def q_apsp(s, d, name, compressed=False):
    return reach.apsp(_pick(s, d, name, compressed)).select("src", "dst", F.col("hops").cast("long").alias("hops"))


def q_cores(s, d, name):
    c = relay(s, d, name)
    found = reach.cores(c, 3, 3).select("vid")
    #: Every relay of the first phase is a biclique of the original graph: each of its pairs must be a link.
    own, g = c.bicliques.filter("phase = 1").join(found, "vid"), plain(s, d, name)
    if isinstance(g, GroupGraph):
        size = own.groupBy("vid").agg(F.count_if(F.col("side") == "s").alias("s"), F.count_if(F.col("side") == "t").alias("t"))
        pairs = int(size.agg(F.sum(F.col("s") * F.col("t"))).first()[0] or 0)
        return s.createDataFrame([(found.count() > 0, pairs - g.links_within(own))], "any boolean, no_links long")
    pairs = own.filter("side = 's'").selectExpr("vid", "id as src").join(own.filter("side = 't'").selectExpr("vid", "id as dst"), "vid")
    return s.createDataFrame([(found.count() > 0, pairs.join(plain(s, d, name).edges, ["src", "dst"], "left_anti").count())], "any boolean, no_links long")


def q_eigen(s, d, name):
    v = power.eigenvectors(relay(s, d, name), 1, 1e-6, 200).settled().values
    return s.createDataFrame([(round(v[0], 3),)], "value double")


def q_singular(s, d, name):
    v = power.singular_vectors(relay(s, d, name), 1, 1e-6, 300).settled().values
    return s.createDataFrame([(round(v[0], 4),)], "sigma double")


def q_dense(s, d, name):
    g = plain(s, d, name)
    density, _, _ = power.dense_subgraph(g, max_iter=100)
    top = power.singular_vectors(g, 1, 1e-4, 200).settled().values[0]
    ends = g.edges.agg(F.count_distinct("src"), F.count_distinct("dst"), F.count("*")).first()
    return s.createDataFrame([(density >= ends[2] / (ends[0] * ends[1]) ** 0.5 * 0.999, density <= top * 1.001)], "not_below_whole boolean, not_above_sigma boolean")


def q_laplacian(s, d, name):
    """The graph falls into pieces, so the best prefix of the vector has no links to the rest."""
    g = plain(s, d, name)
    side = power.spectral_partition(relay(s, d, name), "sweep", tol=1e-6, max_iter=200)
    cut = g.edges.join(side.selectExpr("id as src", "side as a"), "src").join(side.selectExpr("id as dst", "side as b"), "dst").filter("a <> b")
    return s.createDataFrame([(cut.count(), side.select("side").distinct().count())], "cut long, sides long")


def q_dense_relay(s, d, name):
    one, two = (power.dense_subgraph(g, max_iter=100)[0] for g in (plain(s, d, name), relay(s, d, name)))
    return s.createDataFrame([(abs(one - two) <= 1e-2 * one,)], "same_density boolean")


def q_labels(s, d, name):
    g = plain(s, d, name)
    known = graphs.load(s, d, "embeddings").filter("vec_id % 10 = 0").select(graphs.key("v", "vec_id").alias("ext"), F.col("label").cast("string").alias("label"))
    return power.propagate_labels(relay(s, d, name), g.nodes.join(known, "ext").select("id", "label"), steps=3).select("id", "label")


def q_community(s, d, name):
    rows, c = walks.community(plain(s, d, name), 0)
    return rows.withColumn("conductance", F.round(F.lit(c), 6))


def q_sizes(s, d, names):
    rows = []
    for n in names:
        g = plain(s, d, n)
        rows.append((n, g.nodes.count(), link_count(g)))
    return s.createDataFrame(rows, "graph string, nodes long, edges long")


def q_phases(s, d, name):
    c = relay(s, d, name)
    size = c.bicliques.groupBy("phase", "vid").agg(F.count_if(F.col("side") == "s").alias("s"), F.count_if(F.col("side") == "t").alias("t"))
    saved = {r.phase: r.n for r in size.groupBy("phase").agg(F.sum(F.col("s") * F.col("t") - F.col("s") - F.col("t")).alias("n")).collect()}
    wrong = [b for a, b in zip(c.log[:-1], c.log[1:], strict=True) if a["edges_after"] - b["edges_after"] != saved.get(b["phase"])]
    return s.createDataFrame([(c.log[0]["edges_after"], len(c.log) > 1, len(wrong))], "links long, saves boolean, wrong_phases int")


def q_gaps(s, d, name):
    return gaps.decode_gaps(gaps.encoded(plain(s, d, name))).select(F.col("id").alias("src"), F.explode("out").alias("dst"))


def q_cliques(s, d, name):
    return cliques.expand_cliques(cliques.compress_cliques(plain(s, d, name))[0])


def q_blocks(s, d, name):
    return engine.decompress(cliques.compress_blocks(plain(s, d, name)))


def q_segments(s, d, name):
    return engine.decompress(engine.compress(plain(s, d, name), 1, kind="segment"))


def q_clusters(s, d, name):
    return engine.decompress(engine.compress(plain(s, d, name), 2, order="cluster"))


def q_top_pages(s, d):
    g = plain(s, d, "web")
    return as_operator(relay(s, d, "web")).t(g.nodes.select("id", F.lit(1).alias("x"))).join(g.nodes, "id").filter("ext like 'p%'").orderBy(F.col("x").desc(), "ext").limit(20).select("ext", F.col("x").alias("links"))


def q_host_rollup(s, d):
    p = graphs.page_links(graphs.load(s, d, "pages")).select(F.expr("parse_url(url, 'HOST')").alias("host"), "href", "page_id")
    return p.rollup("host").agg(F.count("*").alias("links"), F.count_distinct("href").alias("targets"))


def q_asof(s, d):
    o = graphs.load(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), "o_orderkey")
    c = o.groupBy("k", "ts").agg(F.max("o_orderkey").alias("latest"))
    e = graphs.load(s, d, "events").select(F.col("user_id").alias("k"), "ts").distinct()
    return graphs.asof_snapshot(e, c, "k", "ts", "latest").filter("latest is not null").select("k", "ts", "latest")


def q_near_events(s, d):
    return graphs.temporal_edges(graphs.load(s, d, "events"), 60)


def q_stream_links(s, d):
    links = stream.user_links(stream.event_stream(s, f"{d}/event[s].parquet"))
    return stream.run_available(stream.new_links(links), "links").select("src", "dst")


def _events(s, d):
    return stream.event_stream(s, f"{d}/event[s].parquet")


def q_stream_sliding(s, d):
    """A day's windows begin every six hours, so each event is in four of them."""
    w = stream.sliding_links(stream.user_links(_events(s, d)))
    return stream.run_available(w, "sliding", "complete").groupBy("src").agg(F.sum("n").alias("n"))


def q_stream_sessions(s, d):
    r = stream.run_available(stream.sessions(_events(s, d), "12 hours"), "sessions", "complete")
    return r.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"), F.sum("n").alias("events"))


def q_stream_follow_ups(s, d):
    return stream.run_available(stream.follow_ups(_events(s, d), "view", "purchase", "2 days", "3 days"), "follow_ups")


def q_stream_transitions(s, d):
    return stream.run_available(stream.key_transitions(_events(s, d)), "transitions")


def q_stream_daily(s, d):
    links = stream.user_links(stream.event_stream(s, f"{d}/event[s].parquet"))
    return stream.run_available(stream.windowed_links(links), "daily", "complete").groupBy("src").agg(F.sum("n").alias("n"))


def queries() -> dict:
    q = {f"links_{n}": partial(q_links, name=n) for n in graphs.PAIRS}
    q |= {f"roundtrip_{n}": partial(q_roundtrip, name=n) for n in ("web", "market", "trade")}
    q |= {f"realdeg_{n}": partial(q_degrees, name=n) for n in ("web", "trade")}
    for way in ("out", "in"):
        q[f"multiply_{way}_web"] = partial(q_multiply, name="web", direction=way, agg="sum")
        q[f"multiply_{way}_plain_web"] = partial(q_multiply, name="web", direction=way, agg="sum", compressed=False)
    q |= {f"multiply_{a}_web": partial(q_multiply, name="web", direction="out", agg=a) for a in ("min", "max", "bit_or")}
    q["multiply_block_web"] = partial(q_block, name="web")
    q["sparse_multiply_web"] = partial(q_sparse, name="web")
    q["walk_3_web"] = partial(q_walk, name="web", steps=3)
    q["pagerank_plain_web"] = partial(q_pagerank, name="web", steps=10, compressed=False)
    q["pagerank_relay_web"] = partial(q_pagerank, name="web", steps=10, compressed=True)
    q |= {"pagerank_auto_web": partial(q_auto, name="web"), "hits_focused_web": partial(q_focused, name="web"), "salsa_exact_nav": partial(q_salsa_exact, name="nav"), "extended_multiply_web": partial(q_extended, name="web"), "levels_web": partial(q_levels, name="web"), "components_strong_web": partial(q_components, name="web", kind="strong")}
    q["pagerank_chain_market"] = partial(q_pagerank_chain, name="market", norm="stochastic")
    q["pagerank_linear_trade"] = partial(q_pagerank_chain, name="trade", norm="linear")
    q["ppr_relay_web"] = partial(q_ppr, name="web", steps=8)
    q["ppr_push_web"] = partial(q_ppr_push, name="web")
    q["hits_plain_web"] = partial(q_hits, name="web", steps=6, compressed=False)
    q["hits_relay_web"] = partial(q_hits, name="web", steps=6, compressed=True)
    q |= {f"salsa_{m}_trade": partial(q_salsa, name="trade", method=m) for m in ("plain", "blackbox", "chain")}
    q["salsa_exact_trade"] = partial(q_salsa_exact, name="trade")
    q["neighbour_sketch_web"] = partial(q_sketch, name="web", hops=2, copies=4)
    q["neighbour_exact_web"] = partial(q_neighbours, name="web", hops=2)
    q["neighbour_hll_web"] = partial(q_hll, name="web", hops=2)
    q["bfs_web"] = partial(q_bfs, name="web")
    q["components_weak_site"] = partial(q_components, name="site", kind="weak")
    q["components_strong_nav"] = partial(q_components, name="nav", kind="strong")
    q["apsp_region_tree"] = partial(q_apsp, name="region_tree")
    q["matching_trade"] = partial(q_matching, name="trade")
    q["cores_market"] = partial(q_cores, name="market")
    q["eigen_site"] = partial(q_eigen, name="site")
    q["singular_market"] = partial(q_singular, name="market")
    q["dense_trade"] = partial(q_dense, name="trade")
    q["partition_cluster"] = partial(q_laplacian, name="cluster")
    q["labels_cluster"] = partial(q_labels, name="cluster")
    q["community_site"] = partial(q_community, name="site")
    q["apsp_relay_transit"] = partial(q_apsp, name="transit", compressed=True)
    q["neighbour_hll_relay_web"] = partial(q_hll, name="web", hops=2, compressed=True)
    q["dense_relay_trade"] = partial(q_dense_relay, name="trade")
    q |= {f"salsa_two_step_{m}_trade": partial(q_salsa, name="trade", method=m, form="two_step") for m in ("plain", "blackbox")}
    q |= {"at_phase_web": partial(q_at_phase, name="web", phase=1), "store_web": partial(q_store, name="web"), "validate_web": partial(q_validate, name="web")}
    q["graph_sizes"] = partial(q_sizes, names=("web", "nav", "market", "trade", "cluster"))
    q["phases_web"] = partial(q_phases, name="web")
    q["gaps_web"] = partial(q_gaps, name="web")
    q["cliques_site"] = partial(q_cliques, name="site")
    q["blocks_transit"] = partial(q_blocks, name="transit")
    q["segments_nav"] = partial(q_segments, name="nav")
    q["clusters_nav"] = partial(q_clusters, name="nav")
    q |= {"top_pages": q_top_pages, "host_rollup": q_host_rollup, "asof_orders": q_asof, "near_events": q_near_events, "stream_links": q_stream_links, "stream_daily": q_stream_daily}
    q |= {"stream_sliding": q_stream_sliding, "stream_sessions": q_stream_sessions, "stream_follow_ups": q_stream_follow_ups, "stream_transitions": q_stream_transitions}
    return q


def oracle_sql() -> dict[str, str]:
    g = lambda name, rest: f"WITH {with_graph(name)}\n{rest}"
    o = {f"links_{n}": links_sql(n) for n in PAIRS}
    o |= {f"roundtrip_{n}": g(n, "SELECT src, dst FROM e") for n in ("web", "market", "trade")}
    o |= {f"realdeg_{n}": g(n, "SELECT id, outdeg, indeg FROM d") for n in ("web", "trade")}
    out, into = "SELECT dst AS id, CAST(sum(src % 97) AS BIGINT) AS x FROM e GROUP BY 1", "SELECT src AS id, CAST(sum(dst % 97) AS BIGINT) AS x FROM e GROUP BY 1"
    o |= {"multiply_out_web": g("web", out), "multiply_out_plain_web": g("web", out), "multiply_in_web": g("web", into), "multiply_in_plain_web": g("web", into)}
    o |= {f"multiply_{a}_web": g("web", f"SELECT dst AS id, {a}(src % 97) AS x FROM e GROUP BY 1") for a in ("min", "max", "bit_or")}
    o["multiply_block_web"] = g("web", "SELECT dst AS id, CAST(sum(src % 97) AS BIGINT) AS x1, CAST(sum(src % 89) AS BIGINT) AS x2 FROM e GROUP BY 1")
    o["sparse_multiply_web"] = g("web", "SELECT dst AS id, count(*) AS x FROM e WHERE src < 5 GROUP BY 1")
    o["walk_3_web"] = walk_sql("web", 3)
    o["pagerank_plain_web"] = o["pagerank_relay_web"] = pagerank_sql("web", 10, 8)
    o["ppr_push_web"] = g("web", "SELECT id, true AS within FROM v")
    o["pagerank_auto_web"] = pagerank_sql("web", 110, 6)
    o["hits_focused_web"] = g("web", ", k AS (SELECT 0 AS id UNION SELECT dst FROM e WHERE src = 0 UNION SELECT src FROM e WHERE dst = 0)\nSELECT src, dst FROM e WHERE src IN (SELECT id FROM k) AND dst IN (SELECT id FROM k)")
    o["extended_multiply_web"] = g("web", "SELECT 0::BIGINT AS wrong_relays, CAST(sum(src % 97) AS BIGINT) AS total FROM e")
    o["levels_web"] = "SELECT true AS one_a_level, true AS three_closed"
    o["neighbour_hll_web"] = "SELECT true AS mean_small, true AS p95_small"
    o["matching_trade"] = "SELECT 0::BIGINT AS used_twice, 0::BIGINT AS no_links, 0::BIGINT AS can_be_added"
    o["cores_market"] = "SELECT true AS any, 0::BIGINT AS no_links".replace("any", '"any"')
    o["dense_trade"] = "SELECT true AS not_below_whole, true AS not_above_sigma"
    o["partition_cluster"] = "SELECT 0::BIGINT AS cut, 2::BIGINT AS sides"
    o["labels_cluster"] = g("cluster", "SELECT v.id, CAST(m.label AS VARCHAR) AS label FROM v JOIN embeddings m ON v.ext = 'v' || m.vec_id WHERE m.label IN (SELECT label FROM embeddings JOIN v ON ext = 'v' || vec_id WHERE vec_id % 10 = 0)")
    o["community_site"] = g("site", "SELECT id, 0.0::DOUBLE AS conductance FROM (SELECT 0 AS id UNION SELECT dst FROM e WHERE src = 0)")
    o["phases_web"] = g("web", "SELECT count(*) AS links, true AS saves, 0::INT AS wrong_phases FROM e")
    o["components_strong_web"] = f"WITH RECURSIVE {with_graph('web')}, r AS (SELECT id AS a, id AS b FROM v UNION SELECT r.a, e.dst FROM r JOIN e ON e.src = r.b)\nSELECT x.a AS id, min(x.b) AS component FROM r x JOIN r y ON x.a = y.b AND x.b = y.a GROUP BY 1"
    half = "SELECT s.id, s.c, (na / (SELECT count(*) FROM d WHERE indeg > 0) + nh / (SELECT count(*) FROM d WHERE outdeg > 0)) / 2 AS m, n FROM s JOIN t USING (c)"
    o["salsa_exact_nav"] = f"WITH RECURSIVE {with_graph('nav')}, r AS (SELECT id, id AS c FROM v UNION SELECT b.dst, r.c FROM r JOIN (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) b ON b.src = r.id), s AS MATERIALIZED (SELECT id, min(c) AS c FROM r GROUP BY 1), t AS (SELECT c, count(*) FILTER (indeg > 0)::DOUBLE AS na, count(*) FILTER (outdeg > 0)::DOUBLE AS nh, sum(indeg) AS n FROM s JOIN d USING (id) GROUP BY 1)\nSELECT id, round(m * indeg / n, 8) AS authority, round(m * outdeg / n, 8) AS hub FROM d JOIN ({half}) USING (id)"
    o["pagerank_chain_market"] = pagerank_sql("market", 80, 6)
    o["pagerank_linear_trade"] = pagerank_sql("trade", 80, 6)
    o["ppr_relay_web"] = pagerank_sql("web", 8, 8, "CASE WHEN id < 5 THEN 0.2 ELSE 0.0 END::DOUBLE")
    o["hits_plain_web"] = o["hits_relay_web"] = hits_sql("web", 6)
    exact = "SELECT id, round(indeg::DOUBLE / (SELECT count(*) FROM e), {0}) AS authority, round(outdeg::DOUBLE / (SELECT count(*) FROM e), {0}) AS hub FROM d"
    o |= {f"salsa_{m}_trade": g("trade", exact.format(6)) for m in ("plain", "blackbox", "chain")}
    o["salsa_exact_trade"] = g("trade", exact.format(8))
    o["neighbour_sketch_web"] = sketch_sql("web", 2, 4)
    o["neighbour_exact_web"] = g("web", "SELECT id, count(*) AS n FROM (SELECT id, id AS t FROM v UNION SELECT src, dst FROM e UNION SELECT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src) GROUP BY 1")
    o["bfs_web"] = f"WITH RECURSIVE {with_graph('web')}, r AS (SELECT 0::BIGINT AS id, 0::BIGINT AS hops UNION SELECT e.dst, r.hops + 1 FROM r JOIN e ON e.src = r.id WHERE r.hops < 40)\nSELECT id, min(hops) AS hops FROM r GROUP BY 1"
    o["components_weak_site"] = f"WITH RECURSIVE {with_graph('site')}, r AS (SELECT id, id AS c FROM v UNION SELECT b.dst, r.c FROM r JOIN (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) b ON b.src = r.id)\nSELECT id, min(c) AS component FROM r GROUP BY 1"
    o["components_strong_nav"] = g("nav", "SELECT id, id AS component FROM v")  # bipartite, all links one way
    o["apsp_region_tree"] = f"WITH RECURSIVE {with_graph('region_tree')}, r AS (SELECT id AS src, id AS dst, 0::BIGINT AS hops FROM v UNION ALL SELECT r.src, e.dst, r.hops + 1 FROM r JOIN e ON e.src = r.dst)\nSELECT src, dst, hops FROM r"
    o["apsp_relay_transit"] = f"WITH RECURSIVE {with_graph('transit')}, r AS (SELECT id AS src, id AS dst, 0::BIGINT AS hops FROM v UNION SELECT r.src, e.dst, r.hops + 1 FROM r JOIN e ON e.src = r.dst WHERE r.hops < 6)\nSELECT src, dst, min(hops) AS hops FROM r GROUP BY ALL"
    o["neighbour_hll_relay_web"] = o["neighbour_hll_web"]
    o["dense_relay_trade"] = "SELECT true AS same_density"
    o |= {f"salsa_two_step_{m}_trade": o["salsa_plain_trade"] for m in ("plain", "blackbox")}
    o |= {"at_phase_web": g("web", "SELECT src, dst, true AS as_logged FROM e"), "store_web": g("web", "SELECT src, dst FROM e")}
    o["validate_web"] = "SELECT unnest(['loops', 'parallel', 'lost', 'extra', 'repeated', 'rank_out', 'rank_in', 'out_degree', 'in_degree', 'relay_counts', 'too_long', 'saving']) AS \"check\", 0::BIGINT AS violations"
    keyed = "SELECT user_id, event_id, ts, json_extract_string(props, '$.k') AS k FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL"
    o["stream_sliding"] = f"SELECT 'u' || user_id AS src, CAST(4 * count(*) AS BIGINT) AS n FROM ({keyed}) GROUP BY 1"
    o["stream_sessions"] = "SELECT user_id, CAST(count(*) AS BIGINT) AS sessions, max(n) AS longest, CAST(sum(n) AS BIGINT) AS events FROM (SELECT user_id, run, count(*) AS n FROM (SELECT *, sum(CASE WHEN ts - before <= INTERVAL 12 HOUR THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS run FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events)) GROUP BY ALL) GROUP BY 1"
    o["stream_follow_ups"] = "SELECT a.user_id, a.ts AS at, b.ts AS later FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 2 DAY"
    o["stream_transitions"] = f"SELECT user_id, k AS src, nk AS dst FROM (SELECT user_id, k, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nk FROM ({keyed})) WHERE k <> nk"
    o["eigen_site"] = g("site", "SELECT round(CAST(max(outdeg) AS DOUBLE), 3) AS value FROM d")  # cliques: size - 1
    o["singular_market"] = "SELECT round(max(sqrt(c * s)), 4) AS sigma FROM (SELECT c_nationkey AS k, count(*)::DOUBLE AS c FROM customer GROUP BY 1) JOIN (SELECT s_nationkey AS k, count(*)::DOUBLE AS s FROM supplier GROUP BY 1) USING (k)"
    o["graph_sizes"] = " UNION ALL ".join(f"SELECT '{n}' AS graph, (SELECT count(*) FROM (SELECT src FROM ({links_sql(n)}) UNION SELECT dst FROM ({links_sql(n)}))) AS nodes, (SELECT count(*) FROM ({links_sql(n)})) AS edges" for n in ("web", "nav", "market", "trade", "cluster"))
    o["gaps_web"] = g("web", "SELECT src, dst FROM e")
    o["cliques_site"] = g("site", "SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e")
    o["blocks_transit"] = g("transit", "SELECT src, dst FROM e")
    o["segments_nav"] = o["clusters_nav"] = g("nav", "SELECT src, dst FROM e")
    o["top_pages"] = f"SELECT dst AS ext, count(*) AS links FROM ({links_sql('web')}) WHERE dst LIKE 'p%' GROUP BY 1 ORDER BY links DESC, ext LIMIT 20"
    o["host_rollup"] = f"SELECT host, count(*) AS links, count(DISTINCT href) AS targets FROM (SELECT regexp_extract(url, '^[a-z]+://([^/:?#]*)', 1) AS host, unnest({HREF}) AS href FROM pages) GROUP BY ROLLUP (host)"
    o["asof_orders"] = "SELECT e.k, e.ts, o.latest FROM (SELECT DISTINCT user_id AS k, ts FROM events) e ASOF JOIN (SELECT o_custkey AS k, o_orderdate AS ts, max(o_orderkey) AS latest FROM orders GROUP BY ALL) o ON e.k = o.k AND e.ts >= o.ts"
    o["near_events"] = "SELECT a.user_id AS src, b.user_id AS dst, min(floor(epoch(b.ts))::BIGINT - floor(epoch(a.ts))::BIGINT) AS gap FROM events a JOIN events b ON a.event_type = b.event_type AND floor(epoch(b.ts)) - floor(epoch(a.ts)) BETWEEN 0 AND 60 AND a.user_id <> b.user_id GROUP BY ALL"
    o["stream_links"] = links_sql("userkey")
    o["stream_daily"] = "SELECT 'u' || user_id AS src, CAST(count(*) AS BIGINT) AS n FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1"
    return o


