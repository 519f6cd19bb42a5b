"""Dense numbers for keys without a single-task sort."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import materialize


def dense_index(df: DataFrame, order: list[str], name: str = "id", start: int = 0) -> DataFrame:
    """Add ``name``: the row's place in the order of ``order``, from ``start``. Rows must differ in ``order``.

    Rows are range-sorted and written; each range numbers its own rows as it writes them, and the ranges' sizes (one
    number a range, on the driver) give offsets. The result is a projection of what was written.
    """
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__r", F.monotonically_increasing_id())
    ranged = materialize(ranged, "index")
    part = F.shiftright("__r", 33)
    sizes = {r.p: r.n for r in ranged.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}
    offsets, before = [], start
    for p in range(max(sizes, default=-1) + 1):
        offsets.append(before)
        before += sizes.get(p, 0)
    offset = F.get(F.lit(np.array(offsets, np.int64)), part.cast("int")) if offsets else F.lit(start)
    return ranged.withColumn(name, (offset + F.col("__r").bitwiseAND((1 << 33) - 1)).cast("long")).drop("__r")


def running_sums(df: DataFrame, order: list[str], sums: dict[str, str]) -> DataFrame:
    """Add for each name in ``sums`` the sum of that column over the rows up to this one in the order of ``order``.

    Rows must differ in ``order``. Ranges sum their own rows, and the ranges' totals give offsets, as in ``dense_index``.
    """
    ranged = materialize(df.repartitionByRange(*order).withColumn("__p", F.spark_partition_id()), "running")
    totals = ranged.groupBy("__p").agg(*[F.sum(c).alias(f"__t_{name}") for name, c in sums.items()])
    before = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("__p", *[F.coalesce(F.sum(f"__t_{name}").over(before), F.lit(0)).alias(f"__b_{name}") for name in sums])
    up = Window.partitionBy("__p").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    own = ranged.withColumns({f"__o_{name}": F.sum(c).over(up) for name, c in sums.items()}).join(offsets, "__p")
    return own.select(*df.columns, *[(F.col(f"__o_{name}") + F.col(f"__b_{name}")).alias(name) for name in sums])


def intern_ids(pairs: DataFrame, src: str = "src", dst: str = "dst") -> tuple[DataFrame, DataFrame]:
    """(edges with long ids, dictionary (id, ext)) for pairs of string keys; ids follow the keys' binary order."""
    ext = pairs.select(F.col(src).alias("ext")).unionByName(pairs.select(F.col(dst).alias("ext"))).filter("ext is not null").distinct()
    words = materialize(dense_index(ext, ["ext"]).select("id", "ext"), "dictionary")
    left = words.select(F.col("id").alias("__s"), F.col("ext").alias("__se"))
    right = words.select(F.col("id").alias("__d"), F.col("ext").alias("__de"))
    edges = pairs.join(left, F.col(src) == F.col("__se")).join(right, F.col(dst) == F.col("__de")).select(F.col("__s").alias("src"), F.col("__d").alias("dst"))
    return edges, words
