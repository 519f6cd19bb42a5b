"""Neighbourhoods, distances, connectivity and matching, all by products."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import lowest_set, lowest_zero_place
from ..linalg.spmv import multiply, sparse
from ..model import Graph, GroupGraph, LinkGraph, degrees, node_ids
from ..operators.components import connected_components
from ..storage import materialize, materialize_with

PHI = 0.77351  # fixed value: bias of the probabilistic count of the lowest zero bit
#: So many rounds' tables are read side by side before they are written as one.
MERGE = 20


def sketch_words(ids: DataFrame, copies: int = 32, key: str = "id") -> DataFrame:
    """(id, w0..): one bit of 63 in each copy, the k-th with probability 2^-(k+1), from md5 so that SQL can rebuild it."""
    digest = lambda i: F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(i)), F.col(key).cast("string"))), 1, 15), 16, 10).cast("long")
    return ids.select("id", *[lowest_set(digest(i), 1 << 59).alias(f"w{i}") for i in range(copies)])


def neighbourhood_sketch(g: Graph, hops: int, copies: int = 32, direction: str = "out", names: DataFrame | None = None) -> DataFrame:
    """(id, w0.., estimate): nodes within ``hops`` of each node along ``direction``, by OR of neighbours' bits.

    names: (id, ext) makes bits depend on ext. A node counts itself.
    """
    w = sketch_words(names if names is not None else node_ids(g), copies, "ext" if names is not None else "id")
    own = materialize(w, "sketch")
    cols = [f"w{i}" for i in range(copies)]
    push = "in" if direction == "out" else "out"  # bits travel against the links to count what links reach
    for _ in range(hops):
        got = multiply(g, own, push, "bit_or")
        own = materialize(own.unionByName(got).groupBy("id").agg(*[F.bit_or(c).alias(c) for c in cols]), "sketch")
    zero = lambda c: lowest_zero_place(F.col(c))
    mean = sum((zero(c) for c in cols[1:]), zero(cols[0])) / float(copies)
    return own.select("id", *cols, (F.pow(F.lit(2.0), mean) / PHI).alias("estimate"))


def neighbourhood_exact(g: Graph, hops: int, direction: str = "out") -> DataFrame:
    """(id, n): exact number of nodes within ``hops``, itself included; the ground truth for sketches."""
    once = lambda r: r.distinct()
    if isinstance(g, GroupGraph):
        return _within_groups(g, hops, direction)
    pairs = node_ids(g).select(F.col("id").alias("of"), "id")
    for _ in range(hops):
        pairs = materialize(pairs.unionByName(_across(g, pairs, direction, once, loops=True)).distinct(), "pairs")
    return pairs.groupBy(F.col("of").alias("id")).agg(F.count("*").alias("n"))


def _within_groups(g: GroupGraph, hops: int, direction: str) -> DataFrame:
    """As ``neighbourhood_exact``: a group that is reached whole is one row, told by its hub, whatever its size."""
    a, b = ("src", "dst") if direction == "out" else ("dst", "src")
    links = materialize(g.hubs().select(F.col(a).alias("x"), F.col(b).alias("y")), "hubs")
    inside = links.filter("x < 0").select(F.col("x").alias("hub"), F.col("y").alias("node"))  # what a hub stands for
    whole = inside.select(F.col("hub").alias("x"), F.col("node").alias("m")).join(links.select(F.col("x").alias("m"), "y"), "m").select("x", "y")
    step = materialize(links.filter("x >= 0").unionByName(whole).distinct(), "step")
    rows = node_ids(g).select(F.col("id").alias("of"), "id")
    for _ in range(hops):
        rows = materialize(rows.unionByName(rows.join(step, F.col("id") == F.col("x")).select("of", F.col("y").alias("id"))).distinct(), "pairs")
    size = inside.groupBy(F.col("hub").alias("id")).agg(F.count("*").alias("n"))
    groups = rows.filter("id < 0").join(size, "id").select("of", "n")
    held = rows.filter("id < 0").select("of", F.col("id").alias("hub"))
    alone = rows.filter("id >= 0").join(inside, F.col("id") == F.col("node"), "left").join(held, ["of", "hub"], "left_anti").select("of", F.lit(1).cast("long").alias("n"))
    return groups.unionByName(alone).groupBy(F.col("of").alias("id")).agg(F.sum("n").alias("n"))


def _across(g: Graph, rows: DataFrame, direction: str, merge, loops: bool = False) -> DataFrame:
    """Rows (id, ...) moved along one link of the original graph; ``merge`` joins those that meet in a node.

    On a compressed graph rows that meet in a relay go on as one, which is where its links are saved; where links
    follow from groups, those that meet in a group. With ``loops`` a row may also stay where it is.
    """
    a, b = ("src", "dst") if direction == "out" else ("dst", "src")
    grouped = isinstance(g, GroupGraph)
    edges = (g.hubs() if loops else g.star) if grouped else g.edges
    links = edges.select(F.col(a).alias("id"), F.col(b).alias("__to"))
    move = lambda r: merge(r.join(links, "id").drop("id").withColumnRenamed("__to", "id").select(*rows.columns))
    if isinstance(g, LinkGraph) and not grouped:
        return move(rows)
    there = None
    for _ in range(2 if grouped else max(g.levels_out, g.levels_in) + 1):
        rows = materialize(move(rows), "across")
        real = rows.filter("id >= 0")
        there = real if there is None else there.unionByName(real)
        rows = rows.filter("id < 0")
    return merge(there)


def neighbourhood_hll(g: Graph, hops: int, direction: str = "out", bits: int = 12) -> DataFrame:
    """(id, estimate) with Spark's own sketches merged over links, in relays first where there are some."""
    union = lambda r: r.groupBy("id").agg(F.hll_union_agg("s").alias("s"))
    s = materialize(node_ids(g).groupBy("id").agg(F.hll_sketch_agg("id", bits).alias("s")), "hll")
    for _ in range(hops):
        got = _across(g, s, "in" if direction == "out" else "out", union, loops=True)
        s = materialize(s.unionByName(got).groupBy("id").agg(F.hll_union_agg("s").alias("s")), "hll")
    return s.select("id", F.hll_sketch_estimate("s").alias("estimate"))


def bfs(g: Graph, sources: DataFrame, max_hops: int | None = None, direction: str = "out") -> DataFrame:
    """(id, hops) of the nodes that ``sources`` (id) reach; relays on the way count nothing.

    With ``max_hops``, an error where nodes lie beyond it.
    """
    front = materialize(sources.select("id").distinct().join(node_ids(g), "id", "left_semi").select("id", F.lit(0).alias("hops")), "front")
    step = lambda front, k: sparse(g, front.select("id", F.lit(k).alias("hops")), direction, "min")
    return _reached(front, step, ["id"], "front", max_hops)


def apsp(g: Graph, max_hops: int | None = None) -> DataFrame:
    """(src, dst, hops) for all pairs that are connected; for small graphs. ``max_hops`` as in ``bfs``."""
    front = materialize(node_ids(g).select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0).alias("hops")), "pairs")
    step = lambda front, k: _across(g, front.select("src", F.col("dst").alias("id")), "out", lambda r: r.distinct()).select("src", F.col("id").alias("dst"), F.lit(k).alias("hops"))
    return _reached(front, step, ["src", "dst"], "pairs", max_hops)


def _reached(front: DataFrame, step, keys: list[str], tag: str, max_rounds: int | None = None) -> DataFrame:
    """``front`` and all rows that ``step(front, round)`` adds until it adds no new ``keys``."""
    seen, k = front, 0
    while True:
        k += 1
        front, n = materialize_with(step(front, k).join(seen, keys, "left_anti").select(*seen.columns), tag, n=F.count(F.lit(1)))
        if not n["n"]:
            return seen
        if max_rounds is not None and k > max_rounds:
            raise RuntimeError(f"{n['n']} rows lie beyond {max_rounds} rounds")
        seen = seen.unionByName(front)
        if k % MERGE == 0:
            seen = materialize(seen, tag)


def components(g: Graph, kind: str = "weak", max_rounds: int | None = None) -> DataFrame:
    """(id, component): smallest id of the weak component, or of the strong one by reachability colouring.

    Strong: nodes without links from or to others that are left go first, round by round, as they are alone. The rest
    is coloured in the order of a hash, so that ids that rise along the links don't settle one component a round. With
    ``max_rounds``, an error where nodes are left after so many colourings.
    """
    if kind == "weak":
        edges = g.hubs() if isinstance(g, GroupGraph) else g.edges
        edges = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))  # relays and hubs join what they connect
        comp = connected_components(edges).alias("c")
        best = comp.filter("id >= 0").groupBy("component").agg(F.min("id").alias("least"))
        found = comp.join(best, "component").filter("id >= 0").select("id", F.col("least").alias("component"))
        return node_ids(g).join(found, "id", "left").select("id", F.coalesce("component", "id").alias("component"))
    if kind != "strong":
        raise ValueError(f"unknown kind {kind!r}")
    if isinstance(g, GroupGraph):
        return _strong_of_groups(g, max_rounds)
    done, rounds = None, 0
    left, n = _trimmed(g, node_ids(g))
    while n:
        rounds += 1
        if max_rounds is not None and rounds > max_rounds:
            raise RuntimeError(f"{n} nodes are left after {max_rounds} rounds")
        color = _spread(g, left.select("id", F.struct(F.xxhash64("id").alias("h"), "id").alias("c")), left, "out")  # first of those that reach each node
        back = _spread_back(g, color.filter("id = c.id").select("id", "c"), color)
        found = materialize(back.join(back.groupBy("c").agg(F.min("id").alias("component")), "c").select("id", "component"), "found")
        done = found if done is None else done.unionByName(found)
        done = materialize(done, "done") if rounds % MERGE == 0 else done
        left, n = _trimmed(g, left.join(found, "id", "left_anti"))
    if done is None:
        return node_ids(g).select("id", F.col("id").alias("component"))
    return node_ids(g).join(done, "id", "left").select("id", F.coalesce("component", "id").alias("component"))


def _strong_of_groups(g: GroupGraph, max_rounds: int | None) -> DataFrame:
    """As ``components``: nodes that all link to each other are one node, their least; other groups keep a hub."""
    both = g.members.filter("side = 'b'")
    least = both.groupBy("grp").agg(F.min("id").alias("one"))
    named = both.join(least, "grp")
    one = node_ids(g).join(named.select("id", "one"), "id", "left").select("id", F.coalesce("one", "id").alias("one"))
    hubs = named.select((-F.col("first") - 1).alias("id"), "one").distinct()
    after = (g.nodes.agg(F.max("id")).first()[0] or 0) + 1  # numbers of the other hubs, above all nodes'
    hubs = hubs.unionByName(g.members.filter("side <> 'b'").select((-F.col("first") - 1).alias("id"), (F.lit(after) + F.col("first")).alias("one")).distinct())
    one = materialize(one.unionByName(hubs), "one")
    end = lambda name: one.select(F.col("id").alias(name), F.col("one").alias(f"__{name}"))
    links = g.hubs().join(end("src"), "src").join(end("dst"), "dst").select(F.col("__src").alias("src"), F.col("__dst").alias("dst"))
    found = components(LinkGraph.of(links, one.selectExpr("one as id")), "strong", max_rounds)
    return one.filter("id >= 0").join(found.selectExpr("id as one", "component"), "one").select("id", "component")


def _trimmed(g: Graph, left: DataFrame) -> tuple[DataFrame, int]:
    """The nodes of ``left`` (and their number) without those that no path inside it leads to or from, as far as that goes."""
    left, n = materialize_with(left, "left", n=F.count(F.lit(1)))
    before, n = None, n["n"]
    while n and n != before:
        one = left.select("id", F.lit(1).alias("x"))
        kept = left.join(multiply(g, one, "out", "max"), "id", "left_semi").join(multiply(g, one, "in", "max"), "id", "left_semi")
        left, seen = materialize_with(kept, "left", n=F.count(F.lit(1)))
        before, n = n, seen["n"]
    return left, n


def _spread(g: Graph, start: DataFrame, within: DataFrame, direction: str) -> DataFrame:
    c = materialize(start, "colors")
    while True:
        got = multiply(g, c, direction, "min").select("id", F.col("c").alias("n")).join(within, "id", "left_semi")
        c, seen = materialize_with(c.join(got, "id", "left").select("id", F.least("c", "n").alias("c"), (F.col("n") < F.col("c")).alias("moved")), "colors", moved=F.count_if("moved"))
        c = c.select("id", "c")
        if not seen["moved"]:
            return c


def _spread_back(g: Graph, roots: DataFrame, color: DataFrame) -> DataFrame:
    """Nodes that reach their colour's root inside the colour. Colours spread separately, as rows (id, c)."""
    if not isinstance(g, LinkGraph) or isinstance(g, GroupGraph):  # rows of one colour that meet in a relay go on as one
        own = color.select("id", "c")
        step = lambda front, _: _across(g, front, "in", lambda r: r.distinct()).join(own, ["id", "c"], "left_semi").select("id", "c")
        return _reached(materialize(roots, "back"), step, ["id", "c"], "back")
    same = materialize(g.edges.join(color.select(F.col("id").alias("src"), F.col("c").alias("cs")), "src").join(color.select(F.col("id").alias("dst"), F.col("c").alias("cd")), "dst").filter("cs = cd").select("src", "dst"), "inside")
    step = lambda front, _: front.join(same, F.col("id") == F.col("dst")).select(F.col("src").alias("id"), "c").distinct()
    return _reached(materialize(roots, "back"), step, ["id", "c"], "back")


def min_cut_bound(g: Graph) -> int:
    """Least degree (in plus out): an upper bound of the edge connectivity."""
    return int(degrees(g).agg(F.min(F.col("outdeg") + F.col("indeg"))).first()[0] or 0)


def maximal_matching(g: LinkGraph, max_rounds: int = 100) -> DataFrame:
    """(src, dst): a matching that no edge extends, at least half of the maximum.

    In each round the edges whose hash is the least at both their ends are taken, so the least of all always is.
    """
    edges, matched = g.edges.select("src", "dst", F.xxhash64("src", "dst").alias("h")), None
    for _ in range(max_rounds):
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id"), F.struct("h", "src", "dst").alias("e"))
        best = ends.groupBy("id").agg(F.min("e").alias("e")).groupBy("e").agg(F.count("*").alias("n")).filter("n = 2")
        taken, n = materialize_with(best.select("e.src", "e.dst"), "matched", n=F.count(F.lit(1)))
        if not n["n"]:
            break
        matched = taken if matched is None else matched.unionByName(taken)
        used = taken.select(F.explode(F.array("src", "dst")).alias("id"))
        edges = materialize(edges.join(used.withColumnRenamed("id", "src"), "src", "left_anti").join(used.withColumnRenamed("id", "dst"), "dst", "left_anti").select("src", "dst", "h"), "free")
    return matched if matched is not None else g.edges.limit(0)


def cores(c, least_sources: int = 2, least_targets: int = 2) -> DataFrame:
    """(vid, sources, targets) of mined bicliques of at least that size."""
    n = c.bicliques.groupBy("vid").agg(F.count_if(F.col("side") == "s").alias("sources"), F.count_if(F.col("side") == "t").alias("targets"))
    return n.filter((F.col("sources") >= least_sources) & (F.col("targets") >= least_targets))
