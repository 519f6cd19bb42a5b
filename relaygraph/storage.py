"""Materialisation in the folder that driver and executors share."""

from __future__ import annotations

import dataclasses
import functools
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, Observation, SparkSession

#: Edges a bucket: small graphs get a bucket for so many, up to one a core; large ones as many buckets as it takes.
SMALL, LARGE = 50_000, 4_000_000

_scopes: list[list[tuple[str, str | None]]] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; an own temporary folder only where it is unset (as in tests)."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        found = tempfile.mkdtemp(prefix="relaygraph-")
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def bucket_count(spark: SparkSession, rows: int) -> int:
    cores = spark.sparkContext.defaultParallelism
    return int(max(1, min(cores, -(-rows // SMALL)), -(-rows // LARGE)))


def materialize(df: DataFrame, tag: str = "table", partition_by: list[str] | None = None, bucket: tuple[str, int] | None = None, lasting: bool = False) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again: cuts lineage and survives lost executors.

    ``bucket``: (column, number); rows are hashed to that many buckets, and joins and aggregations over the column
    with as many shuffle partitions move none of them again.
    """
    spark, name = df.sparkSession, f"{tag.replace('-', '_')}_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{name}"
    if _scopes and not lasting:
        _scopes[-1].append((path, f"relaygraph_{name}" if bucket else None))
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    if not bucket:
        writer.parquet(path)
        return spark.read.schema(df.schema).parquet(path)
    writer.bucketBy(bucket[1], bucket[0]).sortBy(bucket[0]).format("parquet").option("path", path).saveAsTable(f"relaygraph_{name}")
    return spark.table(f"relaygraph_{name}").select(*df.columns)


def _remove(spark: SparkSession, path: str, table: str | None = None) -> None:
    if table:
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(conf).delete(place, True)


def discard(df: DataFrame) -> None:
    """Remove the files of a materialized table that nothing reads any more."""
    for path in _paths(df):
        _remove(df.sparkSession, path, f"relaygraph_{path.rsplit('/', 1)[1]}")


def _paths(df: DataFrame) -> set[str]:
    base = shared_dir(df.sparkSession)
    plain = base.split(":", 1)[1].lstrip("/") if ":" in base else base.lstrip("/")
    files = (f.split(":", 1)[-1].lstrip("/") for f in df.inputFiles())
    return {f"{base}/{f[len(plain) + 1 :].split('/', 1)[0]}" for f in files if f.startswith(plain + "/")}


def _frames(x) -> list[DataFrame]:
    if isinstance(x, DataFrame):
        return [x]
    if dataclasses.is_dataclass(x) and not isinstance(x, type):
        return [f for v in vars(x).values() for f in _frames(v)]
    if isinstance(x, dict):
        x = x.values()
    return [f for v in x for f in _frames(v)] if isinstance(x, (list, tuple)) or type(x).__name__ == "dict_values" else []


@contextmanager
def scope():
    """Tables written inside are removed at the end, but those that the frames given to ``keep`` read."""
    own: list[tuple[str, str | None]] = []
    kept: list = []
    _scopes.append(own)
    try:
        yield kept.append
    finally:
        _scopes.remove(own)
        frames = _frames(kept)
        stay = set().union(*(_paths(f) for f in frames)) if frames else set()
        spark = SparkSession.getActiveSession()
        for path, table in own:
            if path in stay:
                if _scopes:
                    _scopes[-1].append((path, table))
            elif spark is not None:
                _remove(spark, path, table)


def tidy(f):
    """Decorator: of the tables that ``f`` writes only those stay that its result reads."""

    @functools.wraps(f)
    def run(*args, **options):
        with scope() as keep:
            out = f(*args, **options)
            keep(out)
            return out

    return run


@contextmanager
def partitions(spark: SparkSession, n: int):
    """Shuffles planned inside have ``n`` partitions, as many as the buckets that they meet.

    With no more of them than cores, plans are not changed between stages: there is nothing to coalesce or to split,
    and waiting for each stage's statistics would take longer than the stage.
    """
    new = {"spark.sql.shuffle.partitions": str(n)}
    if n <= spark.sparkContext.defaultParallelism:
        new["spark.sql.adaptive.enabled"] = "false"
    old = {k: spark.conf.get(k) for k in new}
    for k, v in new.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


@contextmanager
def settings(spark: SparkSession, new: dict[str, str]):
    """Settings of the session inside; the old ones come back after."""
    old = {k: spark.conf.get(k, None) for k in new}
    for k, v in new.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def materialize_with(df: DataFrame, tag: str, bucket: tuple[str, int] | None = None, **totals) -> tuple[DataFrame, dict]:
    """As ``materialize``, with totals (aggregate expressions) observed by the same job."""
    seen = Observation()
    out = materialize(df.observe(seen, *[e.alias(k) for k, e in totals.items()]), tag, bucket=bucket)
    return out, seen.get
