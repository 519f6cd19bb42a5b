"""Compressed graphs on disk and in the catalog."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import RelayGraph
from .gaps import encode_gaps

TABLES = ("nodes", "edges", "bicliques", "names")


def save(c: RelayGraph, path: str, encoding: str = "edges") -> None:
    """Edges partitioned by source level and sorted by source, as the level-wise product reads them.

    encoding 'gaps' also writes each node's targets as one gap-coded blob.
    """
    spark = c.edges.sparkSession
    for name in TABLES:
        df = getattr(c, name)
        if name == "edges":
            df.repartitionByRange("lvl_out", "src").sortWithinPartitions("lvl_out", "src").write.partitionBy("lvl_out").mode("overwrite").parquet(f"{path}/edges")
        else:
            df.write.mode("overwrite").parquet(f"{path}/{name}")
    spark.createDataFrame([(c.levels_out, c.levels_in, json.dumps(c.log))], "levels_out int, levels_in int, log string").write.mode("overwrite").parquet(f"{path}/meta")
    if encoding == "gaps":
        adj = c.edges.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("out"))
        encode_gaps(adj).write.mode("overwrite").parquet(f"{path}/gaps")


def load(spark: SparkSession, path: str) -> RelayGraph:
    meta = spark.read.parquet(f"{path}/meta").first()
    t = {n: spark.read.parquet(f"{path}/{n}") for n in TABLES}
    t["edges"] = t["edges"].select("src", "dst", "lvl_out", "tgt_out", "lvl_in", "tgt_in")
    return RelayGraph(t["nodes"], t["edges"], t["bicliques"], t["names"], meta.levels_out, meta.levels_in, json.loads(meta.log))


def register(c: RelayGraph, name: str) -> None:
    """Temporary views name_nodes, name_edges and name_adj for SQL users."""
    c.nodes.createOrReplaceTempView(f"{name}_nodes")
    c.edges.createOrReplaceTempView(f"{name}_edges")
    c.edges.groupBy(F.col("src").alias("id"), F.col("lvl_out").alias("lvl")).agg(F.array_sort(F.collect_list("dst")).alias("out")).createOrReplaceTempView(f"{name}_adj")
