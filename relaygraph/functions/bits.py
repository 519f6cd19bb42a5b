"""Bit expressions of neighbourhood sketches."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def lowest_set(v: Column, when_zero: int) -> Column:
    """The lowest set bit alone; ``when_zero`` for 0."""
    return F.when(v == 0, F.lit(when_zero).cast("long")).otherwise(v.bitwiseAND(-v))


def lowest_zero_place(v: Column) -> Column:
    """Place of the lowest zero bit."""
    return F.bit_count(F.bitwise_not(v).bitwiseAND(v + 1) - 1)
