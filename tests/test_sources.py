"""Readers, joins in time, streams, plans and spectral methods."""

import datetime as dt

import numpy as np
import pytest
from pyspark.sql import functions as F

from relaygraph.compress import engine
from relaygraph.linalg.spmv import spmv
from relaygraph.measure.measures import compare, sketch_error, stats, storage
from relaygraph.model import LinkGraph
from relaygraph.plans import inspect
from relaygraph.reach import reach
from relaygraph.sources import graphs
from relaygraph.spectral import power
from relaygraph.streaming import edges as stream
from relaygraph.walk import walks


def symmetric(spark, n=12, p=0.4, seed=2):
    r = np.random.default_rng(seed).random((n, n)) < p
    e = np.triu(r, 1)
    e = (e | e.T).astype(float)
    pairs = [(int(i), int(j)) for i, j in np.argwhere(e)]
    return LinkGraph.of(spark.createDataFrame(pairs, "src long, dst long")), e


def test_readers(spark, tmp_path):
    (tmp_path / "e.tsv").write_text("a\tb\n# no\nb\tc\n")
    (tmp_path / "adj").write_text("a b c\nb\nc a\n")
    got = graphs.read_edges(spark, str(tmp_path / "e.tsv")).collect()
    assert {tuple(r) for r in got} == {("a", "b"), ("b", "c")}
    got = graphs.read_edges(spark, str(tmp_path / "adj"), "adjacency").collect()
    assert {tuple(r) for r in got} == {("a", "b"), ("a", "c"), ("c", "a")}


def test_as_of(spark):
    p = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, t int")
    c = spark.createDataFrame([(1, 2, "a"), (1, 5, "b"), (2, 10, "c")], "k int, t int, v string")
    assert {(r.k, r.t): r.v for r in graphs.asof_snapshot(p, c, "k", "t", "v").collect()} == {(1, 5): "b", (1, 1): None, (2, 9): None}


def test_links_of_pages(spark):
    p = spark.createDataFrame([(1, "http://h.x/a/b", '<a href="/c"><a class="k" href="d"><a href="http://y/">')], "page_id long, url string, html string")
    assert [r.target for r in graphs.page_links(p).collect()] == ["http://h.x/c", "http://h.x/a/d", "http://y/"]


def test_stream_equals_batch(spark, tmp_path):
    rows = [(i, dt.datetime(2024, 1, 1 + i % 9, i % 24), i % 5, "view", 1.0, '{"k": %d}' % (i % 7)) for i in range(200)]
    df = spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    for k in range(4):
        df.filter(F.col("event_id") % 4 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    links = stream.user_links(stream.event_stream(spark, str(tmp_path / "in")))
    assert {tuple(r) for r in stream.run_available(stream.new_links(links), "t").select("src", "dst").collect()} == {(f"u{i % 5}", f"k{i % 7}") for i in range(200)}
    daily = stream.run_available(stream.windowed_links(links), "d", "complete")
    assert daily.agg(F.sum("n")).first()[0] == 200


def test_spectra(spark):
    g, e = symmetric(spark)
    top = power.eigenvectors(g, 1, 1e-4, 40)
    assert abs(top.values[0] - np.linalg.eigvalsh(e)[-1]) < 1e-2
    s = power.singular_vectors(g, 1, 1e-4, 20)
    assert abs(s.values[0] - np.linalg.svd(e)[1][0]) < 1e-2


def test_unknown_cut_is_refused():
    with pytest.raises(ValueError):
        power.spectral_partition(None, "other")
    with pytest.raises(ValueError):
        power.spectral_partition(None, "sweep", k=3)


def test_sweep_cut_parts_two_cliques(spark):
    k = [(a + s, b + s) for s in (0, 5) for a in range(5) for b in range(5) if a != b] + [(4, 5), (5, 4)]
    g = LinkGraph.of(spark.createDataFrame(k, "src long, dst long"))
    side = {r.id: r.side for r in power.spectral_partition(g, "sweep").collect()}
    assert len({side[i] for i in range(5)}) == 1 == len({side[i] for i in range(5, 10)}) and side[0] != side[9]


def test_measures_and_sketch(spark):
    g, _ = symmetric(spark, 14, 0.7, 4)
    c = engine.compress(g, 2)
    m = stats(g, c)
    assert m["ratio"] > 1 and m["edges"] == g.edges.count() and storage(g, c)["plain"] > 0
    exact, est = reach.neighbourhood_exact(g, 1), reach.neighbourhood_sketch(c, 1, 16)
    assert sketch_error(est, exact)["mean"] < 1.0
    p = g.nodes.select("id", (F.col("id") * 1.0).alias("score"))
    assert compare(p, p) == {"l1": 0.0, "linf": 0.0, "overlap": 1.0, "tau": 1.0}


def test_push_and_community(spark):
    k = [(a + s, b + s) for s in (0, 5) for a in range(5) for b in range(5) if a != b] + [(4, 5), (5, 4)]
    g = LinkGraph.of(spark.createDataFrame(k, "src long, dst long"))
    rows, value = walks.community(g, 0, eps=1e-3)
    assert {r.id for r in rows.collect()} == {0, 1, 2, 3, 4} and abs(value - 1 / 21) < 1e-9


def test_community_of_a_large_clique_is_whole(spark):
    n = 100
    k = [(a, b) for a in range(n) for b in range(n) if a != b] + [(n, n + 1), (n + 1, n)]
    g = LinkGraph.of(spark.createDataFrame(k, "src long, dst long"))
    rows, value = walks.community(g, 0)
    assert {r.id for r in rows.collect()} == set(range(n)) and value == 0


def test_sweep_has_a_row_for_each_ranked_node(spark):
    n = 1100
    k = [(a, a + 1) for a in range(n)] + [(a + 1, a) for a in range(n)]
    g = LinkGraph.of(spark.createDataFrame(k, "src long, dst long"))
    p = g.nodes.filter(F.col("id") < n).select("id", ((n + 1.0 - F.col("id")) * F.when(F.col("id") == 0, 1).otherwise(2)).alias("p"))
    rows = walks.sweep(g, p).orderBy("place").collect()
    assert [(r.id, r.cut, r.volume) for r in rows] == [(i, 1, 2 * i + 1) for i in range(n)]


def test_community_site_is_the_host_of_the_page(spark):
    from relaygraph import catalog

    folder = "/root/testdata/sf0.1"
    ext = {r.ext: r.id for r in catalog.plain(spark, folder, "site").nodes.collect()}
    seed = next(e for e, i in ext.items() if i == 0)
    host = spark.read.parquet(f"{folder}/pages.parquet").select(F.concat(F.lit("p"), "page_id").alias("ext"), F.expr("parse_url(url, 'HOST')").alias("host"))
    mine = host.join(host.filter(F.col("ext") == seed).select("host"), "host").collect()
    got = catalog.queries()["community_site"](spark, folder).collect()
    assert {r.id for r in got} == {ext[r.ext] for r in mine} and {r.conductance for r in got} == {0.0}


def test_plan_shape(spark):
    g, _ = symmetric(spark)
    y = spmv(g, g.nodes.select("id", F.lit(1).alias("x")))
    assert not inspect.cartesian(y) and not inspect.row_python(y) and inspect.exchanges(y) <= 3


def test_close_singular_values_take_few_products(spark):
    """Bicliques of 4 sources and 10 to 21 targets: the values are the roots of 40 to 84, apart by little."""
    pairs = [(100 * k + i, 100 * k + 50 + j) for k in range(12) for i in range(4) for j in range(10 + k)]
    s = power.singular_vectors(LinkGraph.of(spark.createDataFrame(pairs, "src long, dst long")), 2, 1e-6, 8).settled()
    assert np.allclose(s.values, [84**0.5, 80**0.5], atol=1e-6) and s.iterations <= 8
    x = {r.id: r.x for r in s.vectors[0].collect()}
    assert np.allclose(sorted(abs(v) for v in x.values())[-21:], 21**-0.5, atol=1e-4)
