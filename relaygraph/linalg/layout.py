"""Edges as the products of a loop read them: bucketed by the end that sends, so that no step shuffles them.

A compressed graph's edges fall into four tables: real to real, real to relay, relay to real, and relay to relay by the
level of the sender.  The last one also has a link of each sender to itself, with which a relay's finished value rides
along while those of higher levels are still summed.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, LinkGraph
from ..storage import bucket_count, discard, materialize, materialize_with, partitions, scope


@dataclass
class Layout:
    """direct, down, up: tables (src, dst), src being the end that sends; inner also has its level.

    ``view`` names their ends __s and __d once, as a loop's steps join them again and again.
    """

    buckets: int
    edges: int
    direct: DataFrame
    down: DataFrame | None = None
    up: DataFrame | None = None
    inner: DataFrame | None = None
    levels: int = 0
    named: dict = field(default_factory=dict, repr=False, compare=False)

    def view(self, name: str, level: int | None = None) -> DataFrame:
        key = (name, level)
        if key not in self.named:
            df = getattr(self, name)
            self.named[key] = (df if level is None else df.filter(F.col("lvl") == level)).selectExpr("src as __s", "dst as __d")
        return self.named[key]


def with_loops(inner: DataFrame) -> DataFrame:
    loops = inner.select("src", F.col("src").alias("dst"), "lvl").distinct()
    return inner.unionByName(loops)


def split(g: Graph, direction: str = "out") -> Layout:
    """The tables without any writing, for a single product."""
    if isinstance(g, LinkGraph):
        e = g.edges.select("src", "dst") if direction == "out" else g.transpose().edges
        return Layout(0, 0, e)
    t = g if direction == "out" else g.transpose()
    e = t.edges
    pick = lambda test: e.filter(test).select("src", "dst")
    inner = with_loops(e.filter("lvl_out >= 0 and tgt_out >= 0").select("src", "dst", F.col("lvl_out").alias("lvl")))
    return Layout(0, 0, pick("lvl_out < 0 and tgt_out < 0"), pick("lvl_out < 0 and tgt_out >= 0"), pick("lvl_out >= 0 and tgt_out < 0"), inner, t.levels_out)


def closure(inner: DataFrame, limit: int) -> DataFrame | None:
    """(src, dst): all pairs of relays with a way from one to the other; None beyond ``limit`` pairs.

    Between two relays there is one way at most, as two would make two paths between the same real nodes. So pairs can
    stand for ways in every product, and doubling finds them in logarithmically many rounds.
    """
    with scope() as keep:
        pairs, n = materialize_with(inner.select("src", "dst"), "closure", n=F.count(F.lit(1)))
        while n["n"] <= limit:
            far = pairs.selectExpr("src", "dst as mid").join(pairs.selectExpr("src as mid", "dst"), "mid").select("src", "dst")
            more, m = materialize_with(pairs.unionByName(far).distinct(), "closure", n=F.count(F.lit(1)))
            if m == n:
                keep(pairs)
                return pairs
            pairs, n = more, m
    return None


def prepare(g: Graph, *directions: str, close: bool = True) -> Layout:
    """Write the layout of each direction once a graph; returns that of the first.

    With ``close``, the links among relays are replaced by the pairs of their closure, where these are at most a
    quarter as many as all links: a product then takes three shuffles whatever the number of levels. Those of one
    direction, turned round, are those of the other. Tables that do not need each other are written side by side.
    """
    made, pairs, at = g.layouts, None, ""
    for way in directions:
        if way in made:
            continue
        n = getattr(next(iter(made.values()), None), "edges", 0) or g.edges.count()
        spark = g.edges.sparkSession
        b, lay = bucket_count(spark, n), split(g, way)
        keep = lambda df, tag: materialize(df.repartition(b, "src"), tag, bucket=("src", b), lasting=True)  # noqa: B023, E731
        lay.buckets, lay.edges = b, n
        with partitions(spark, b):
            names = [x for x in ("direct", "down", "up") if getattr(lay, x) is not None]
            with ThreadPoolExecutor(len(names)) as pool:
                for name, table in zip(names, pool.map(lambda x: keep(getattr(lay, x), x), names), strict=True):  # noqa: B023
                    setattr(lay, name, table)
            if lay.levels > 1:
                if close and lay.levels > 2 and not at:
                    pairs, at = closure(lay.inner.filter("src <> dst"), n // 4), way
                if close and lay.levels > 2 and pairs is not None:
                    own = pairs if way == at else pairs.selectExpr("dst as src", "src as dst")
                    loops = own.select("src").distinct().selectExpr("src", "src as dst")
                    lay.inner, lay.levels = own.unionByName(loops).withColumn("lvl", F.lit(0)), 2
                lay.inner = materialize(lay.inner.repartition(b, "src"), "inner", ["lvl"], bucket=("src", b), lasting=True)
        lay.named.clear()
        made[way] = lay
    if pairs is not None:
        discard(pairs)
    return made[directions[0]]


def layout(g: Graph, direction: str = "out") -> Layout:
    return g.layouts.get(direction) or split(g, direction)
