"""Helpers that the training-data operators share."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..storage import materialize, shared_dir  # noqa: F401


def remainder(col: str, modulus: int):
    """crc32 of an id written as text, modulo ``modulus``; null ids give null."""
    return F.pmod(F.crc32(F.col(col).cast("string").cast("binary")), F.lit(modulus))


def texts_of(batch, name: str, step: int = 64):
    """Texts of one Arrow batch, a few of them in memory at a time; null stays None."""
    column = batch.column(batch.schema.names.index(name))
    for at in range(0, len(column), step):
        yield from column.slice(at, step).to_pylist()


class Cache(dict):
    """Dictionary that computes missing values and starts anew beyond ``limit`` (memory stays bounded); a key counts
    once, and once more for each 64 of its length."""

    def __init__(self, make, limit: int = 400_000):
        super().__init__()
        self.make, self.limit, self.held = make, limit, 0

    def __missing__(self, key):
        value = self.make(key)
        self.held += 1 + len(key) // 64
        if self.held > self.limit:
            self.clear()
            self.held = 1 + len(key) // 64
        self[key] = value
        return value
