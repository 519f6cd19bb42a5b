"""Embedding near-dedup: spherical k-means cells, blocked cosine products, one representative per group.

Vectors are compared only within one label.  Equal vectors are folded first.  Every vector has a home cell (nearest
centroid) and visits the earlier cells that it can have a neighbour in: if x is at home with centroid c and y with
centroid e, then (y - x) must span x's margin (x.c - x.e) along c - e, so x visits e only if that margin is at most
|c - e| * sqrt(2 - 2 * cosine).  The test is exact, so no link is lost; which cells there are affects only the work.
Cells are cut into blocks of bounded size by id hash and compared block against block, a strip of rows at a time.  A
comparison returns each vector's number of links and edges of a spanning forest, never the pairs.

The number of cells follows the largest label.  Centroids are fitted on a bounded sample (``sample`` rows, documented);
every vector is assigned and compared.  Vectors travel as packed doubles.

Defined results: null, empty, zero or non-finite vectors, null labels and null ids link with nothing and are kept;
vectors of different lengths never link; repeated rows link with each other.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from .cells import fit_cells, packed, sampled, unit, vectors_of
from .common import materialize

SLACK = 1e-9
STRIP = 1024


def _assign(batches, centroids: np.ndarray, reach: float):
    """Rows (label, cell, home, rep, m, v): one at home and one for each visit."""
    gaps = np.sqrt(np.maximum(2 - 2 * centroids @ centroids.T, 1e-18)) if len(centroids) else None
    for batch in batches:
        rows = vectors_of(batch.column(3))
        at, cell, home = [], [], []
        same = np.array([i for i, v in enumerate(rows) if len(centroids) and len(v) == centroids.shape[1]], int)
        other = np.array(sorted(set(range(len(rows))) - set(same.tolist())), int)
        at.append(other), cell.append(np.array([-len(rows[i]) for i in other], int)), home.append(np.ones(len(other), bool))
        if len(same):
            dots = unit(np.array([rows[i] for i in same])) @ centroids.T
            own = dots.argmax(axis=1)
            margin = dots[np.arange(len(own)), own][:, None] - dots
            go = (margin <= reach * gaps[own] + SLACK) & (np.arange(len(centroids))[None] <= own[:, None])
            go[np.arange(len(own)), own] = True
            i, j = np.nonzero(go)
            at.append(same[i]), cell.append(j), home.append(own[i] == j)
        take = pa.array(np.concatenate(at).astype(np.int64))
        yield pa.RecordBatch.from_arrays([batch.column(0).take(take), pa.array(np.concatenate(cell).astype(np.int64)), pa.array(np.concatenate(home)), *(batch.column(i).take(take) for i in (1, 2, 3))], names=["label", "cell", "home", "rep", "m", "v"])


def _compare(key, table: pa.Table, cosine: float) -> pa.Table:
    """One task: block ``i`` (at home) against block ``j`` of a cell, or against visitors."""
    side, rep, m = (np.array(table.column(c)) for c in ("side", "rep", "m"))
    x = unit(np.array(vectors_of(table.column("v"))))
    left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    alone = not len(right)
    right = left if alone else right
    n, strips = np.zeros(len(rep), np.int64), []
    for lo in range(0, len(left), STRIP):
        own = left[lo : lo + STRIP]
        links = x[own] @ x[right].T >= cosine
        if alone:
            links[np.arange(len(own)), lo + np.arange(len(own))] = False
        if links.any():
            n[own] += links @ m[right]
            if not alone:
                n[right] += links.T @ m[own]
            strips.append((own, np.packbits(links, axis=1)))
    low, top = rep.copy(), np.iinfo(np.int64).max
    while strips:  # smallest id of each local component
        old = low.copy()
        for own, bits in strips:
            links = np.unpackbits(bits, axis=1, count=len(right)).astype(bool)
            low[own] = np.minimum(low[own], np.where(links, low[right][None], top).min(axis=1))
            low[right] = np.minimum(low[right], np.where(links, low[own][:, None], top).min(axis=0))
        if (low == old).all():
            break
    hit = n > 0
    return pa.table({"rep": pa.array(rep[hit]), "n": pa.array(n[hit]), "root": pa.array(low[hit])})


def cells_for(rows: int, cell_rows: int) -> int:
    """Cells for a label of so many vectors: a few for a few hundred, then one for each ``cell_rows``."""
    return max(1, min(4096, max(-(-rows // cell_rows), min(8, rows // 32))))


def near_vectors(vectors: DataFrame, cosine: float = 0.93, id_col: str = "vec_id", vector: str = "embedding", label: str = "label", cell_rows: int = 2_048, block: int = 8_192, sample: int = 20_000) -> DataFrame:
    """(id, n_links, component_id, kept) for each row."""
    kind = vectors.schema[label].dataType.simpleString()
    base = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(label).alias("label"), F.col(vector).cast("array<double>").alias("v"))
    keyed = base.mapInArrow(lambda b: packed(b, ["id", "label"]), f"id long, label {kind}, ok boolean, v binary")
    keyed = keyed.withColumn("ok", F.expr("ok and id is not null and label is not null")).withColumns({"k1": F.xxhash64("v", "label"), "k2": F.xxhash64("label", "v", F.lit(1))})
    keyed = materialize(keyed, "vectors")
    reps = materialize(keyed.filter("ok").groupBy("k1", "k2").agg(F.min("id").alias("rep"), F.count("*").alias("m"), F.min("label").alias("label"), F.min("v").alias("v")), "reps")
    largest = reps.groupBy("label").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    x = sampled(reps, "rep", sample)[1]
    centroids = fit_cells(unit(x) if len(x) else x, cells_for(largest, cell_rows))
    reach = float(np.sqrt(2 - 2 * cosine))
    spread = reps.select("label", "rep", "m", "v").mapInArrow(lambda b: _assign(b, centroids, reach), f"label {kind}, cell long, home boolean, rep long, m long, v binary")
    spread = materialize(spread, "cells")
    blocks = spread.groupBy("label", "cell").agg(F.ceil(F.count_if("home") / block).cast("long").alias("nb"), F.ceil(F.count_if(~F.col("home")) / block).cast("long").alias("nv")).filter("nb > 0")
    rows = spread.join(blocks, ["label", "cell"]).withColumn("h", F.xxhash64("rep"))
    mine = F.pmod("h", "nb")
    all_of = F.sequence(F.lit(0).cast("long"), F.col("nb") - 1)
    #: Block pairs (i, j), i <= j, of members at home; visitors' blocks are numbered from nb on.
    at_home = F.transform(all_of, lambda j: F.struct(F.least(j, mine).alias("i"), F.greatest(j, mine).alias("j"), F.when(j < mine, 1).otherwise(0).alias("side")))
    hosts = F.when(F.col("nv") > 0, F.transform(F.sequence(F.lit(0).cast("long"), F.greatest(F.col("nv") - 1, F.lit(0))), lambda j: F.struct(mine.alias("i"), (F.col("nb") + j).alias("j"), F.lit(0).alias("side")))).otherwise(F.array().cast("array<struct<i:bigint,j:bigint,side:int>>"))
    visits = F.transform(all_of, lambda i: F.struct(i.alias("i"), (F.col("nb") + F.pmod("h", F.greatest("nv", F.lit(1)))).alias("j"), F.lit(1).alias("side")))
    tasks = rows.select("label", "cell", "rep", "m", "v", F.inline(F.when(F.col("home"), F.concat(at_home, hosts)).otherwise(visits)))
    found = tasks.groupBy("label", "cell", "i", "j").applyInArrow(lambda key, t: _compare(key, t, cosine), "rep long, n long, root long")
    found = materialize(found, "links")
    counts = found.groupBy("rep").agg(F.sum("n").alias("n"))
    comp = connected_components(found.select(F.col("rep").alias("a"), F.col("root").alias("b")))
    whole = reps.select("k1", "k2", "rep", "m").join(counts, "rep", "left").join(comp, F.col("rep") == F.col("id"), "left").select("k1", "k2", (F.coalesce("n", F.lit(0)) + F.col("m") - 1).alias("n"), F.coalesce("component", "rep").alias("c"))
    out = keyed.select("id", "ok", "k1", "k2").join(whole, ["k1", "k2"], "left")
    out = out.select(F.col("id").alias(id_col), F.when(F.col("ok"), F.col("n")).otherwise(0).cast("long").alias("n_links"), F.when(F.col("ok"), F.col("c")).otherwise(F.col("id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True)))
