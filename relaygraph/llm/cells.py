"""Spherical k-means cells, shared by the two operators on embeddings."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def matrix(column, dtype=np.float64) -> list[np.ndarray]:
    """Rows of an Arrow list column."""
    flat = np.asarray(column.flatten(), dtype=dtype)
    ends = np.cumsum([0, *column.value_lengths().to_pylist()])
    return [flat[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


def unit(x: np.ndarray) -> np.ndarray:
    """Rows scaled to length 1 in double precision, through the largest component so that nothing overflows."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def packed(batches, names: list[str], strict: bool = False):
    """Batches of (other columns.., array<double>) with (ok, v): v the vector's doubles as bytes, ok whether it is not
    null, not empty, not zero and free of null and non-finite components. With ``strict`` only such rows."""
    for batch in batches:
        rows = matrix(batch.column(batch.num_columns - 1).fill_null([]) if batch.column(batch.num_columns - 1).null_count else batch.column(batch.num_columns - 1))
        ok = [bool(len(x)) and bool(np.isfinite(x).all()) and bool(x.any()) for x in rows]
        keep = [i for i, good in enumerate(ok) if good or not strict]
        take = pa.array(keep, pa.int64())
        vectors = pa.array([(rows[i] + 0.0).tobytes() for i in keep], pa.binary())  # + 0.0 makes both zeros one
        yield pa.RecordBatch.from_arrays([*(c.take(take) for c in batch.columns[:-1]), pa.array([ok[i] for i in keep], pa.bool_()), vectors], names=[*names, "ok", "v"])


def vectors_of(column) -> list[np.ndarray]:
    """Rows of a column of packed vectors."""
    return [np.frombuffer(x, np.float64) for x in column.to_pylist()]


def sampled(vectors: DataFrame, id_col: str, sample: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids, vectors) of at most ``sample`` rows, those with the smallest id hashes; rows of other lengths than the most
    common one are left out."""
    rows = vectors.select("v", F.xxhash64(F.col(id_col).cast("string")).alias("h"), F.col(id_col).alias("i")).orderBy("h", "i").limit(sample).select("v", "i").toArrow()
    got = vectors_of(rows.column("v"))
    lengths = [len(v) for v in got]
    most = max(sorted(set(lengths)), key=lengths.count) if got else 0
    own = [i for i, n in enumerate(lengths) if n == most]
    return np.array([rows.column("i")[i].as_py() for i in own], np.int64), np.array([got[i] for i in own]).reshape(len(own), most)


def fit_cells(x: np.ndarray, k: int, rounds: int = 8, seed: int = 3) -> np.ndarray:
    """``k`` unit centroids of unit vectors by spherical k-means."""
    if not len(x):
        return np.zeros((0, 0))
    rng = np.random.default_rng(seed)
    k = max(1, min(k, len(x)))
    c = x[rng.choice(len(x), k, replace=False)]
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        norm = np.sqrt((sums * sums).sum(axis=1))
        c = np.where(norm[:, None] > 1e-9, sums / np.maximum(norm, 1e-9)[:, None], c)
    return c
