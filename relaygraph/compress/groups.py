"""Graphs whose links follow from groups, compressed without writing the groups' pairs.

A group of sources and targets is one biclique. A group in which all nodes link to each other has its nodes in order;
two places differ first in one binary digit. The nodes that agree before that digit fall into two blocks, and each block
links to the other: two bicliques. So each ordered pair of nodes lies in exactly one biclique, there are no loops, and n
nodes take 2 n log2 n edges instead of n (n - 1). Blocks whose bicliques save nothing keep their links.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ids import dense_index
from ..model import PHASE, GroupGraph
from ..storage import materialize, materialize_with

#: Members of a group that meet the others in one join key, where its pairs are written.
SHARE = 512


def group_graph(members: DataFrame, rest: DataFrame | None = None) -> GroupGraph | None:
    """The graph of groups (grp, side, ext) and other pairs (src, dst) of keys, if any; None where a node is in two groups.

    ``side`` as in ``GroupGraph``; a group's nodes have either side 'b' or sides 's' and 't'.
    """
    m = materialize(members.filter("grp is not null and ext is not null").select("grp", "side", "ext").distinct(), "members")
    if m.groupBy("ext").count().filter("count > 1").limit(1).count():
        return None
    sizes = m.groupBy("grp").agg(*[F.count_if(F.col("side") == k).alias(k) for k in "bst"])
    sizes = materialize(sizes.filter("b > 1 or (s > 0 and t > 0)"), "sizes")
    m = m.join(sizes, "grp")
    ext = m.select("ext")
    if rest is not None:
        rest = materialize(rest.filter("src is not null and dst is not null and src <> dst").select("src", "dst").distinct(), "pairs")
        ext = ext.unionByName(rest.select(F.col("src").alias("ext"))).unionByName(rest.select(F.col("dst").alias("ext"))).distinct()
    words = dense_index(ext, ["ext"]).select("id", "ext")
    placed = dense_index(m.join(words, "ext").select("grp", "side", "id", "b", "s", "t"), ["grp", "side", "id"], "number")
    starts = placed.groupBy("grp").agg(F.min("number").alias("first"))
    m = placed.join(starts, "grp").select("grp", "side", "id", (F.col("number") - F.col("first")).alias("at"), F.when(F.col("b") > 0, F.col("b")).otherwise(F.col("s") + F.col("t")).alias("size"), "s", "t", "first")
    m = materialize(m, "members")
    if rest is None:
        rest, n = m.filter("false").select(F.col("id").alias("src"), F.col("id").alias("dst")), {"n": 0}
    else:
        word = lambda name: words.select(F.col("id").alias(f"__{name}"), F.col("ext").alias(name))
        rest = rest.join(word("src"), "src").join(word("dst"), "dst").select(F.col("__src").alias("src"), F.col("__dst").alias("dst"))
        home = lambda name: m.select(F.col("id").alias(name), F.col("grp").alias(f"g_{name}"), F.col("side").alias(f"s_{name}"))
        twice = (F.col("g_src") == F.col("g_dst")) & ((F.col("s_src") == "b") | ((F.col("s_src") == "s") & (F.col("s_dst") == "t")))
        rest = rest.join(home("src"), "src", "left").join(home("dst"), "dst", "left").filter(~F.coalesce(twice, F.lit(False))).select("src", "dst")
        rest, n = materialize_with(rest, "rest", n=F.count(F.lit(1)))
    links = sizes.agg(F.sum(F.expr("if(b > 0, b * (b - 1), s * t)"))).first()[0] or 0
    star, sides, relays = stars(m, rest)
    star, k = materialize_with(star, "star", n=F.count(F.lit(1)))
    g = GroupGraph(rest.unionByName(pairs_of(m)), words, members=m.select("grp", "side", "id", "at", "size", "first"), rest=rest, star=star, sides=sides)
    g.links, g.star_links, g.relays = n["n"] + int(links), k["n"], relays
    return g


def met(members: DataFrame, group: str, id: str, size: str):
    """(x, y, condition): ``members`` twice, so that all pairs of a group meet, about ``SHARE`` of the first to a join key.

    Each part of a group's first members meets a copy of all of its second ones, so no task makes a large group's pairs alone.
    """
    parts = F.ceil(F.col(size) / SHARE).cast("int")
    n = int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    x = members.withColumn("part", F.pmod(F.xxhash64(id), parts).cast("int")).repartition(n, group, "part").alias("x")
    y = members.withColumn("part", F.explode(F.sequence(F.lit(0), parts - 1))).alias("y")
    return x, y, (F.col(f"x.{group}") == F.col(f"y.{group}")) & (F.col("x.part") == F.col("y.part"))


def pairs_of(members: DataFrame) -> DataFrame:
    """(src, dst): the links of the groups, written out."""
    x, y, same = met(members, "grp", "id", "size")
    both = x.join(y, same & F.expr("(x.side = 'b' and x.id <> y.id) or (x.side = 's' and y.side = 't')"))
    return both.select(F.col("x.id").alias("src"), F.col("y.id").alias("dst"))


def stars(members: DataFrame, rest: DataFrame, phase: int = 1) -> tuple[DataFrame, DataFrame, int]:
    """(edges with relays for the groups' pairs, members of the bicliques, number of relays).

    A split of a group is told by the place at which its second block begins, which no other split of the group has.
    """
    digits = F.length(F.conv((F.col("size") - 1).cast("string"), 10, 2))
    rows = members.filter("side = 'b'").withColumn("k", F.explode(F.sequence(F.lit(0), (digits - 1).cast("int"))))
    rows = rows.select("grp", "id", "at", "size", "first", F.expr("cast(shiftleft(1L, k) as bigint)").alias("half"), F.expr("shiftright(at, k + 1)").alias("block"), F.expr("shiftright(at, k) & 1").alias("bit"))
    rows = rows.withColumn("split", F.expr("(2 * block + 1) * half")).filter("split < size")
    rows = rows.withColumns({"n0": F.col("half"), "n1": F.expr("least(size - split, half)")})
    vid = lambda bit: -(F.lit(phase * PHASE) + 2 * (F.col("first") + F.col("split")) + bit + 1)
    big = rows.filter("n0 * n1 > n0 + n1")
    few = rows.filter("n0 * n1 <= n0 + n1").select("grp", "split", "bit", "id")
    apart = few.alias("x").join(few.alias("y"), F.expr("x.grp = y.grp and x.split = y.split and x.bit <> y.bit")).select(F.col("x.id").alias("src"), F.col("y.id").alias("dst"))
    two = members.filter("side <> 'b'")
    pays = F.col("s") * F.col("t") > F.col("s") + F.col("t")
    own = two.filter(pays).select((-(F.lit(phase * PHASE) + 2 * F.col("first") + 1)).alias("vid"), "side", "id")
    side = lambda name, bit: big.select(vid(bit).alias("vid"), F.lit(name).alias("side"), "id")
    sides = side("s", F.col("bit")).unionByName(side("t", 1 - F.col("bit"))).unionByName(own)
    sides, seen = materialize_with(sides.select("vid", F.lit(phase).alias("phase"), "side", "id"), "bicliques", n=F.count(F.lit(1)))
    relays = sides.select("vid").distinct().count() if seen["n"] else 0
    links = sides.select(F.when(F.col("side") == "s", F.col("id")).otherwise(F.col("vid")).alias("src"), F.when(F.col("side") == "s", F.col("vid")).otherwise(F.col("id")).alias("dst"))
    return rest.unionByName(apart).unionByName(pairs_of(two.filter(~pays))).unionByName(links), sides, relays
