"""What a physical plan does, for tests of plan shape."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles planned (before adaptive changes)."""
    return len(re.findall(r"\bExchange (?:hash|range|Single|RoundRobin)", physical(df)))


def cartesian(df: DataFrame) -> bool:
    return "CartesianProduct" in physical(df)


def row_python(df: DataFrame) -> bool:
    """Row-at-a-time Python functions."""
    return "BatchEvalPython" in physical(df)


def reads(df: DataFrame) -> list[str]:
    """The columns that each scan reads."""
    return re.findall(r"ReadSchema: struct<([^>]*)>", physical(df))


def partition_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PartitionFilters: \[([^\]]*)\]", physical(df))
