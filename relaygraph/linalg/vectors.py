"""Kernels on vectors held as (id, x)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def dot(x: DataFrame, y: DataFrame) -> float:
    got = x.select("id", F.col("x").alias("a")).join(y.select("id", F.col("x").alias("b")), "id").agg(F.sum(F.col("a") * F.col("b"))).first()[0]
    return float(got or 0.0)


def norm1(x: DataFrame) -> float:
    return float(x.agg(F.sum(F.abs("x"))).first()[0] or 0.0)


def norm2(x: DataFrame) -> float:
    return float(x.agg(F.sqrt(F.sum(F.col("x") * F.col("x")))).first()[0] or 0.0)


def scale(x: DataFrame, by: float) -> DataFrame:
    return x.select("id", (F.col("x") * by).alias("x"))


def axpy(a: float, x: DataFrame, y: DataFrame) -> DataFrame:
    """a * x + y over the ids of y."""
    return y.select("id", F.col("x").alias("b")).join(x.select("id", F.col("x").alias("a")), "id", "left").select("id", (F.col("b") + F.lit(float(a)) * F.coalesce("a", F.lit(0.0))).alias("x"))


def project_out(x: DataFrame, basis: list[DataFrame]) -> DataFrame:
    """x without its parts along the orthonormal vectors of ``basis``."""
    for b in basis:
        x = axpy(-dot(x, b), b, x)
    return x


def normalized(x: DataFrame, kind: str = "l2") -> DataFrame:
    n = norm2(x) if kind == "l2" else norm1(x)
    return scale(x, 1.0 / n) if n else x
