"""Compression, products and rankings against numpy on small graphs."""

import itertools
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from relaygraph.compress import cliques, engine, gaps, groups, mining, store
from relaygraph.compress.engine import decompress
from relaygraph.compress.validate import validate
from relaygraph.compress.weights import finish
from relaygraph.iterate import NotConverged, settled
from relaygraph.linalg import layout
from relaygraph.linalg.layout import prepare
from relaygraph.linalg.spmv import as_operator, explain_levels, near_edges, relay_spmv, sparse, spmv
from relaygraph.model import LinkGraph
from relaygraph.rank.hits import hits
from relaygraph.rank.pagerank import pagerank, stationary
from relaygraph.rank.salsa import salsa
from relaygraph.reach import reach
from relaygraph.sources import graphs
from relaygraph.storage import materialize
from relaygraph.walk import walks


def make(spark, pairs, nodes=None):
    e = spark.createDataFrame(pairs, "src long, dst long") if pairs else spark.createDataFrame([], "src long, dst long")
    return LinkGraph.of(e, None if nodes is None else spark.createDataFrame([(x,) for x in nodes], "id long"))


def some(n, p, seed):
    r = np.random.default_rng(seed).random((n, n))
    return [(i, j) for i, j in itertools.product(range(n), repeat=2) if i != j and r[i, j] < p]


def as_dict(df, col="x"):
    return {r["id"]: r[col] for r in df.collect()}


BICLIQUE = [(s, t) for s in range(3) for t in range(10, 14)]
NESTED = [(s, t) for s in range(4) for t in range(10, 16)] + [(s, t) for s in (4, 5) for t in range(10, 13)]


@pytest.fixture(scope="module")
def dense(spark):
    g = make(spark, some(14, 0.6, 1))
    return g, engine.compress(g, 3)


def test_single_biclique(spark):
    c = engine.compress(make(spark, BICLIQUE))
    assert c.edges.count() == 7 and c.nodes.filter("is_virtual").count() == 1
    r = c.nodes.filter("is_virtual").first()
    assert (r.delta, r["lambda"], r.rank_out, r.rank_in) == (4, 3, 0, 0)


def test_cleaning(spark):
    g = make(spark, [(1, 1), (1, 2), (1, 2), (None, 3), (2, 1)], [9])
    assert g.edges.count() == 2 and {r.id for r in g.nodes.collect()} == {1, 2, 9}
    with pytest.raises(ValueError):
        make(spark, [(-1, 2)])


def test_empty_graph(spark):
    g = make(spark, [])
    c = engine.compress(g)
    assert engine.decompress(c).count() == 0 and c.levels_out == 0


def test_invariants(spark, dense):
    g, c = dense
    assert c.edges.count() < g.edges.count()
    assert not any(validate(c, g).values())


def test_products_are_equal(spark, dense):
    g, c = dense
    x = g.nodes.select("id", (F.col("id") * 7 % 5).alias("x"))
    for way in ("out", "in"):
        for agg in ("sum", "min", "max", "bit_or"):
            assert as_dict(spmv(g, x, way, agg)) == as_dict(relay_spmv(c, x, way, agg))


def test_levels_take_one_shuffle_each(spark, dense):
    g, c = dense
    for close in (False, True):
        h = replace(c, layouts={})
        prepare(h, "out", close=close)
        x = g.nodes.select("id", F.col("id").alias("x"))
        assert as_dict(relay_spmv(h, x)) == as_dict(spmv(g, x)) == as_dict(relay_spmv(h, x, mode="pull"))
    told = explain_levels(c)
    assert told["shuffles"] <= told["levels"] + 1 and explain_levels(c, close=True)["shuffles"] <= 3


def test_sparse_products_and_near_edges(spark, dense):
    g, c = dense
    x = g.nodes.select("id", F.when(F.col("id") < 2, 1).otherwise(0).cast("long").alias("x"))
    want = as_dict(spmv(g, x.filter("x <> 0")))
    for way, h in (("out", g), ("out", c), ("in", g), ("in", c)):
        want = as_dict(spmv(g, x.filter("x <> 0"), way))
        assert as_dict(sparse(h, x, way)) == want == as_dict(sparse(h, x, way, limit=1))
        end = "src" if way == "out" else "dst"
        assert sorted(near_edges(h, [0, 1], way).collect()) == sorted(g.edges.filter(f"{end} < 2").collect())


def test_transpose_and_phases(spark, dense):
    g, c = dense
    back = engine.decompress(c.transpose())
    assert back.exceptAll(g.transpose().edges).count() == 0
    early = engine.at_phase(c, 1)
    assert engine.decompress(early).exceptAll(g.edges).count() == 0 and early.edges.count() >= c.edges.count()


def test_pagerank_forms_agree(spark, dense):
    g, c = dense
    n = g.nodes.count()
    e = np.zeros((n, n))
    for r in g.edges.collect():
        e[r.src, r.dst] = 1
    x = np.full(n, 1 / n)
    w = e / e.sum(axis=1, keepdims=True)
    for _ in range(60):
        x = 0.85 * w.T @ x + 0.15 / n
    for got in (pagerank(g, tol=1e-9, max_iter=40), pagerank(c, tol=1e-9, max_iter=40), pagerank(c, method="chain", tol=1e-9, max_iter=80)):
        s = as_dict(got.scores, "score")
        assert max(abs(s[i] - x[i]) for i in range(n)) < 1e-6
    with pytest.raises(ValueError):
        pagerank(g, method="chain")


def test_salsa_role_of_relays(spark):
    g = graphs.graph(spark, "", "two_relays")
    c = engine.compress(g)
    name = {r.id: r.ext for r in g.nodes.collect()}
    got = {name[r.id]: (r.authority, r.hub) for r in salsa(c, method="chain", tol=1e-10, max_iter=80).scores.collect()}
    for u, h in {"u1": 1 / 6, "u2": 1 / 6, "u5": 1 / 6, "u3": 1 / 4, "u4": 1 / 4}.items():
        assert abs(got[u][1] - h) < 1e-4
    for v, a in {"v1": 3, "v2": 5, "v3": 2, "v4": 2}.items():
        assert abs(got[v][0] - a / 12) < 1e-4


def test_refusals(spark, dense):
    g, c = dense
    with pytest.raises(ValueError):
        hits(c, method="chain")
    with pytest.raises(ValueError):
        as_operator(c, weights=g.edges)
    assert stationary


def test_reach_and_components(spark):
    g = make(spark, [(0, 1), (1, 2), (2, 0), (2, 3), (5, 6)], [8])
    assert as_dict(reach.bfs(g, g.nodes.filter("id = 0")), "hops") == {0: 0, 1: 1, 2: 2, 3: 3}
    assert as_dict(reach.components(g), "component") == {0: 0, 1: 0, 2: 0, 3: 0, 5: 5, 6: 5, 8: 8}
    assert as_dict(reach.components(g, "strong"), "component") == {0: 0, 1: 0, 2: 0, 3: 3, 5: 5, 6: 6, 8: 8}
    assert as_dict(reach.neighbourhood_exact(g, 2), "n")[0] == 3
    m = reach.maximal_matching(g).collect()
    used = [x for r in m for x in r]
    assert len(used) == len(set(used)) and len(m) == 2


def test_pairs_and_sketches_on_compressed_graphs(spark, dense):
    g, c = dense
    assert c.levels_out > 0
    pairs = [{(r.src, r.dst): r.hops for r in reach.apsp(x).collect()} for x in (g, c)]
    assert pairs[0] == pairs[1] and max(pairs[0].values()) > 1
    for direction in ("out", "in"):
        exact = as_dict(reach.neighbourhood_exact(g, 1, direction), "n")
        assert as_dict(reach.neighbourhood_hll(c, 1, direction), "estimate") == exact  # so few are counted exactly


def test_reach_has_no_silent_limit(spark, monkeypatch):
    monkeypatch.setattr(reach, "MERGE", 2, raising=False)
    path = make(spark, [(i, i + 1) for i in range(5)])
    for cut in (lambda: reach.bfs(path, path.nodes.filter("id = 0"), 3), lambda: reach.apsp(path, 3)):
        with pytest.raises(RuntimeError):
            cut()
    assert as_dict(reach.bfs(path, path.nodes.filter("id = 0"), 5), "hops") == {i: i for i in range(6)}


def test_strong_components_of_chains_are_whole(spark):
    chain = make(spark, [(i, i + 1) for i in range(6)])
    assert as_dict(reach.components(chain, "strong", 2), "component") == {i: i for i in range(7)}
    rings = make(spark, [x for i in range(0, 8, 2) for x in ((i, i + 1), (i + 1, i), (i + 1, i + 2))][:-1])
    assert as_dict(reach.components(rings, "strong"), "component") == {i: i // 2 * 2 for i in range(8)}
    with pytest.raises(RuntimeError):
        reach.components(rings, "strong", 0)


def test_walk(spark, dense):
    g, c = dense
    p0 = spark.createDataFrame([(0, 1.0)], "id long, x double")
    a, b = (as_dict(walks.walk_distribution(x, p0, 2)) for x in (g, c))
    assert all(abs(a[k] - b[k]) < 1e-12 for k in a) and abs(sum(a.values()) - 1) < 1e-9


def test_gap_coding():
    for v in ([], [0], [5, 9, 10, 2**40], [-(2**41), -3, 7], list(range(0, 1000, 3))):
        assert gaps.decode_list(gaps.encode_list(v)) == v


def test_cliques_and_blocks(spark):
    k = [(a, b) for a in range(6) for b in range(6) if a != b] + [(0, 9), (9, 0)]
    g = make(spark, k)
    star, member = cliques.compress_cliques(g)
    want = {(min(a, b), max(a, b)) for a, b in k}
    assert {tuple(r) for r in cliques.expand_cliques(star).collect()} == want and star.count() < len(want)
    d = make(spark, some(24, 0.9, 3))
    c = cliques.compress_blocks(d)
    assert engine.decompress(c).exceptAll(d.edges).count() == 0 and c.edges.count() < d.edges.count()


def test_store(spark, dense, tmp_path):
    g, c = dense
    store.save(c, str(tmp_path / "g"), "gaps")
    back = store.load(spark, str(tmp_path / "g"))
    assert engine.decompress(back).exceptAll(g.edges).count() == 0


def test_variants(spark):
    g = make(spark, NESTED)
    for options in ({"kind": "segment"}, {"order": "cluster"}, {"second_pass": False}):
        c = engine.compress(g, 1, **options)
        assert engine.decompress(c).exceptAll(g.edges).count() == 0


def test_upkeep(spark, dense):
    from relaygraph.compress.delta import apply_delta, compact

    g, c = dense
    before = {tuple(r) for r in g.edges.collect()}
    out = sorted(before)[:3]
    add = [p for p in itertools.product(range(14), repeat=2) if p[0] != p[1] and p not in before][:4] + [out[0]]
    frame = lambda rows: spark.createDataFrame(rows, "src long, dst long")
    d = apply_delta(c, frame(add), frame(out))
    want = (before - set(out)) | set(add)
    assert {tuple(r) for r in engine.decompress(d).collect()} == want
    x = g.nodes.select("id", F.col("id").alias("x"))
    assert as_dict(relay_spmv(d, x)) == as_dict(spmv(make(spark, sorted(want)), x))
    assert {tuple(r) for r in engine.decompress(compact(d)).collect()} == want


def test_refusals_on_compressed_graphs(spark, dense):
    from relaygraph.spectral import power

    g, c = dense
    for f in (lambda: power.eigenvectors(c), lambda: power.laplacian_vectors(c), lambda: stationary(c, g.nodes, 0.15)):
        with pytest.raises(ValueError):
            f()
    with pytest.raises(NotConverged):
        settled(pagerank(c, tol=0.0, max_iter=1))


def test_worked_examples(spark):
    for name in ("fig2", "fig3", "two_relays"):
        g = graphs.graph(spark, "", name)
        assert not any(validate(engine.compress(g), g).values())
    g = graphs.graph(spark, "", "fig2")
    name = {r.ext: r.id for r in g.nodes.collect()}
    x = g.nodes.select("id", (F.col("id") + 1).alias("x"))
    y = as_dict(relay_spmv(engine.compress(g), x))
    assert y[name["v"]] == sum(name[f"u{i}"] + 1 for i in range(1, 6)) and y[name["v2"]] == sum(name[f"u{i}"] + 1 for i in (3, 4, 5))


def test_chain_without_role_swap_fails(spark):
    c = engine.compress(graphs.graph(spark, "", "two_relays"))
    good, bad = (as_dict(salsa(c, method="chain", tol=1e-9, max_iter=20, role_swap=r).scores, "hub") for r in (True, False))
    assert max(abs(good[k] - bad[k]) for k in good) > 0.01


@pytest.mark.parametrize(
    "name, options",
    [("W13", {"names": ("transit",), "steps": (3,)}), ("W15", {"names": ("cluster",), "steps": 2}), ("W16", {"names": ("userkey",), "max_iter": 3}), ("W19", {"names": ("region_tree",)})],
)
def test_workloads_agree_on_both_graphs(spark, name, options):
    from relaygraph.workloads import run_workload

    rows = {(r.method, r.measure): r.value for r in run_workload(spark, "/root/testdata/sf0.001", name, phases=2, **options).collect()}
    assert {m for m, _ in rows} == {"plain", "relay"}
    for (method, measure), value in rows.items():
        if measure.startswith("linf") or measure.endswith("apart"):
            assert abs(value) < 1e-9, (method, measure)
        if measure.startswith(("mass", "accuracy", "density", "sigma")) or measure.endswith(("_value", "_rows", "_distinct")):
            assert abs(value - rows["plain", measure]) < 1e-3 * max(1.0, abs(value)), (method, measure)


def test_links_that_follow_from_groups_are_not_written(spark):
    from relaygraph.compress.groups import group_graph

    sizes = {"a": 1, "b": 2, "c": 3, "d": 8, "e": 21}
    cliques_ = [(k, "b", f"{k}{i:02}") for k, n in sizes.items() for i in range(n)]
    two = [("m", "s", f"m{i}") for i in range(6)] + [("m", "t", f"n{i}") for i in range(5)] + [("o", "s", "o"), ("o", "t", "p"), ("q", "s", "q"), (None, "b", "z"), ("d", "b", "d00")]
    others = [("b00", "b01"), ("e00", "d00"), ("e00", "e00"), ("x", "m0"), ("x", "m0"), ("n0", "m0"), ("m0", "n0"), (None, "x")]
    g = group_graph(spark.createDataFrame(cliques_ + two, "grp string, side string, ext string"), spark.createDataFrame(others, "src string, dst string"))
    want = {(a, b) for k, n in sizes.items() for a, b in itertools.permutations([f"{k}{i:02}" for i in range(n)], 2)}
    want |= {(f"m{i}", f"n{j}") for i in range(6) for j in range(5)} | {("o", "p"), ("e00", "d00"), ("x", "m0"), ("n0", "m0")}
    word = {r.id: r.ext for r in g.nodes.collect()}
    assert [word[i] for i in sorted(word)] == sorted({x for p in want for x in p})
    named = lambda df: sorted((word[r.src], word[r.dst]) for r in df.collect())
    assert named(g.edges) == sorted(want) and g.links == len(want) > g.star_links == g.star.count()
    for phases in (1, 3):
        c = engine.compress(g, phases)
        assert named(engine.decompress(c)) == sorted(want) and not any(validate(c, g).values())
        assert named(engine.decompress(engine.at_phase(c, 1))) == sorted(want)
    assert group_graph(spark.createDataFrame([("a", "b", "x"), ("c", "b", "x")], "grp string, side string, ext string"), spark.createDataFrame([], "src string, dst string")) is None
    plain = LinkGraph(g.edges, g.nodes)
    for f in (lambda g: reach.neighbourhood_exact(g, 2), lambda g: reach.neighbourhood_hll(g, 2), lambda g: reach.components(g, "strong"), lambda g: reach.apsp(g)):
        assert sorted(map(tuple, f(g).collect())) == sorted(map(tuple, f(plain).collect()))
    one = engine.compress(g, 1)
    score = g.nodes.select("id", (1.0 + F.pmod(F.xxhash64("id"), F.lit(50))).alias("key"))
    assert sorted(map(str, walks.prefixes(one, score).collect())) == sorted(map(str, walks.prefixes(plain, score).collect()))
    assert g.links_within(one.bicliques) == one.bicliques.groupBy("vid").agg(F.expr("count_if(side = 's') * count_if(side = 't') as n")).agg(F.sum("n")).first()[0]
    wrong = spark.createDataFrame([(-1, "s", 0), (-1, "s", 1), (-1, "t", 0), (-1, "t", 2)], "vid long, side string, id long")
    pairs = {(0, 0), (0, 2), (1, 0), (1, 2)}
    assert g.links_within(wrong) == len(pairs & {(r.src, r.dst) for r in g.edges.collect()})
    assert sorted(map(tuple, cliques.expand_cliques(cliques.compress_cliques(g)[0]).collect())) == sorted({(min(r), max(r)) for r in map(tuple, g.edges.collect())})


def test_components_take_whole_groups_and_pairs_are_dealt(spark, monkeypatch):
    from relaygraph.compress import groups

    rows = [("a", "b", f"a{i}") for i in range(6)] + [("c", "b", f"c{i}") for i in range(3)] + [("m", "s", f"m{i}") for i in range(4)] + [("m", "t", f"n{i}") for i in range(5)]
    others = [("a1", "m0"), ("n2", "a3"), ("n1", "m1"), ("x", "n2"), ("m2", "m3"), ("a0", "y"), ("y", "c1"), ("z0", "z1"), ("z1", "z0")]
    monkeypatch.setattr(groups, "SHARE", 2)
    g = groups.group_graph(spark.createDataFrame(rows, "grp string, side string, ext string"), spark.createDataFrame(others, "src string, dst string"))
    plain = LinkGraph(g.edges, g.nodes)
    assert g.edges.count() == g.edges.distinct().count() == g.links == 6 * 5 + 3 * 2 + 4 * 5 + len(others)
    assert sorted(map(tuple, cliques.expand_cliques(cliques.compress_cliques(g)[0]).collect())) == sorted({(min(r), max(r)) for r in map(tuple, g.edges.collect())})
    want = {kind: sorted(map(tuple, reach.components(plain, kind).collect())) for kind in ("weak", "strong")}
    monkeypatch.setattr(g, "edges", None)  # the groups' pairs are not read
    assert {kind: sorted(map(tuple, reach.components(g, kind).collect())) for kind in want} == want


def test_neighbourhoods_count_whole_groups(spark, monkeypatch):
    from relaygraph.compress.groups import group_graph

    rows = [("a", "b", f"a{i}") for i in range(6)] + [("m", "s", f"m{i}") for i in range(4)] + [("m", "t", f"n{i}") for i in range(5)]
    others = [("a1", "m0"), ("n2", "a3"), ("n1", "m1"), ("x", "n2"), ("m2", "m3"), ("a0", "y")]
    g = group_graph(spark.createDataFrame(rows, "grp string, side string, ext string"), spark.createDataFrame(others, "src string, dst string"))
    plain = LinkGraph(g.edges, g.nodes)
    for way in ("out", "in"):
        assert sorted(map(tuple, reach.neighbourhood_exact(g, 2, way).collect())) == sorted(map(tuple, reach.neighbourhood_exact(plain, 2, way).collect()))
    monkeypatch.setattr(g, "edges", None)  # the groups' pairs are not read
    assert reach.neighbourhood_exact(g, 1).count() == g.nodes.count()


def test_a_phase_sorts_all_beginnings_once(spark):
    e = spark.createDataFrame([(a, b) for a in range(6) for b in range(10, 15) if (a + b) % 7], "src long, dst long")
    b = materialize(mining.baskets(e), "baskets")
    member = mining.mine_phase(b, 1)
    assert member.count() and not set(member.inputFiles()) & set(b.inputFiles())


def test_links_among_relays_are_closed_once_for_both_directions(spark, monkeypatch):
    calls, close = [], layout.closure
    monkeypatch.setattr(layout, "closure", lambda inner, limit: calls.append(1) or close(inner, 100))
    edges = [(0, -1), (1, -1), (-1, -2), (2, -2), (-2, -3), (3, -3), (-3, -4), (-4, 4), (-4, 5), (-2, 6)]
    sides = [(v, 1, s, i) for v in (-1, -2, -3, -4) for s, i in [("s", a) for a, b in edges if b == v] + [("t", b) for a, b in edges if a == v]]
    names = spark.createDataFrame([(i,) for i in range(7)], "id long")
    c = finish(names, spark.createDataFrame(edges, "src long, dst long"), spark.createDataFrame(sides, "vid long, phase int, side string, id long"), [{"phase": 1, "edges_after": len(edges)}])
    assert calls == [1] and [c.layouts[way].levels for way in ("out", "in")] == [2, 2]
    links = {(0, 4), (0, 5), (0, 6), (1, 4), (1, 5), (1, 6), (2, 4), (2, 5), (2, 6), (3, 4), (3, 5)}
    assert {tuple(r) for r in decompress(c).collect()} == links
    x = names.selectExpr("id", "pow(2, id) as x")
    for way, (a, b) in (("out", (0, 1)), ("in", (1, 0))):
        want = {k[b]: sum(2.0 ** o[a] for o in links if o[b] == k[b]) for k in links}
        assert {r.id: r.x for r in relay_spmv(c, x, way).collect()} == want


def test_pages_of_web_are_searched_once(spark, monkeypatch):
    calls, search = [], graphs.page_links
    monkeypatch.setattr(graphs, "page_links", lambda pages: calls.append(1) or search(pages))
    g = graphs.graph(spark, "/root/testdata/sf0.001", "web")
    assert len(calls) == 1 and g.links == graphs.links(spark, "/root/testdata/sf0.001", "web").count()


@pytest.mark.parametrize("norm", ["stochastic", "linear"])
def test_a_chain_that_loses_mass_settles_with_its_walks(spark, norm):
    """Sources link to sinks only: walks end after one link, so few steps do."""
    g = make(spark, BICLIQUE + [(20, 12), (21, 13)])
    c = engine.compress(g, 3)
    r = settled(pagerank(c, method="chain", norm=norm, tol=1e-12, max_iter=12))
    want = as_dict(settled(pagerank(g, tol=1e-12, max_iter=400)).scores, "score")
    got = as_dict(r.scores, "score")
    assert r.report.iterations <= 12 and got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-10 for i in want)


def test_gap_lists_of_groups_need_no_pairs(spark, monkeypatch):
    rows = [("big", "b", f"x{i}") for i in range(1200)] + [("small", "b", "y1"), ("small", "b", "y2"), ("alone", "b", "z")] + [("two", "s", f"s{i}") for i in range(3)] + [("two", "t", f"t{i}") for i in range(2)]
    others = [("x5", "q"), ("x5", "x6"), ("x7", "y1"), ("q", "x1"), ("s1", "t1"), ("t1", "s1"), ("q", "q")]
    g = groups.group_graph(spark.createDataFrame(rows, "grp string, side string, ext string"), spark.createDataFrame(others, "src string, dst string"))
    want = {(r.src, r.dst) for r in g.edges.collect()}
    g.edges = None  # the written-out pairs
    monkeypatch.setattr(gaps, "HELD", 120_000)
    got = gaps.decode_gaps(gaps.encoded(g)).select("id", F.explode("out").alias("dst")).collect()
    assert len(got) == len(want) == g.links and {(r.id, r.dst) for r in got} == want


def test_decode_lists_with_empty_and_long_gaps():
    lists = [[], [5], [0, 127, 128, 1 << 40, (1 << 62) + 3], [], [3, 4, 5], list(range(0, 1 << 20, 1013)), []]
    blobs = [gaps.encode_list(x) for x in lists]
    at = np.cumsum([0, *map(len, blobs)])
    values, starts = gaps.decode_lists(np.frombuffer(b"".join(blobs), np.uint8), at)
    assert [values[a:b].tolist() for a, b in zip(starts, starts[1:])] == lists


def test_dense_index_writes_once(spark, monkeypatch):
    from relaygraph import ids, storage

    written = []
    monkeypatch.setattr(ids, "materialize", lambda *a, **k: written.append(a) or storage.materialize(*a, **k))
    rows = ids.dense_index(spark.range(1000).selectExpr("id * 7919 % 1009 as k", "id"), ["k"], "place", 3).orderBy("k").collect()
    assert [r.place for r in rows] == list(range(3, 1003)) and len(written) == 1
    assert ids.dense_index(spark.range(0).selectExpr("id as k"), ["k"]).collect() == []
    plan = ids.dense_index(spark.range(10).selectExpr("id as k"), ["k"])._jdf.queryExecution().toString()
    assert "Window" not in plan
