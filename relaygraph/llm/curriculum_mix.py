"""Mixing sources to target weights by a time-varying curriculum.

Every source has a weight schedule over training time (values at equally spaced knots, linear between).  Integrated
and scaled to the source's target it is the cumulative demand for the source's words at any time.  A source's
documents stand in the order of a hash of id and text; a copy that begins after ``c`` of its source's words is read when the demand reaches
``c``, so inverting the demand gives its position in [0, 1].  Further epochs continue where the source's words end.
Range-sorting copies by position gives the training order (``placed`` numbers it, ``training_order`` writes it out).

Targets: sources share all words by weight, none beyond ``most`` times its own words; the excess is shared again by
weight.  That is the level at which min(most * size, level * weight) sums to all words, found by running sums over
sources sorted by most * size / weight.

Prefix sums over a source use (source, hash bucket) sums first, so that a source with a third of all rows is spread
over all buckets.  Defined results: null text has size 0; null source is a source of its own, last; repeated rows are
taken one by one; no words at all gives targets of 0.  The last copy that reaches a target is cut there.
"""

from __future__ import annotations

import re
from collections.abc import Sequence
from itertools import islice

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..ids import dense_index
from .common import materialize

WORDS = r"[^\x20\x09-\x0D]+"
COPY = "struct<epoch:int,position:double,words:bigint>"


def words_in(text: str) -> Column:
    """Number of words of the text column; null gives 0."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORDS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: Sequence[float] = (5, 2, 1), most: int = 3) -> DataFrame:
    """(source, source_size, weight, target, number) for one row per source, (source, source_size) in.

    ``weights`` repeat over the sources by code point, null last.  One row per source meets in one task.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    s = sizes.withColumn("number", F.row_number().over(by_name) - 1)
    s = s.withColumn("weight", F.element_at(cycle, (F.pmod("number", F.lit(len(weights))) + 1).cast("int")))
    rising = Window.orderBy((F.col("source_size") / F.col("weight")).asc(), "number")
    before, whole = rising.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    s = s.withColumn("__rest", F.sum("source_size").over(whole) - F.coalesce(F.sum(F.lit(most) * F.col("source_size")).over(before), F.lit(0)))
    s = s.withColumn("__level", F.col("__rest") / (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    free = F.col("__level") * F.col("weight") <= F.lit(most) * F.col("source_size")
    s = s.withColumn("__at", F.min(F.when(free, F.struct(F.row_number().over(rising).alias("k"), F.col("__level").alias("level")))).over(whole))
    capped = (F.lit(most) * F.col("source_size")).cast("double")
    target = F.when(F.sum("source_size").over(whole) == 0, F.lit(0.0)).otherwise(F.least(capped, F.coalesce(F.col("__at.level") * F.col("weight"), capped)))
    return s.withColumn("target", target).select("source", "source_size", "weight", "target", "number")


def default_schedule() -> Column:
    """Weights at five knots: even-numbered sources fade out, odd-numbered ones fade in."""
    falling, rising = ([F.lit(x) for x in v] for v in ((1.5, 1.25, 1.0, 0.75, 0.5), (0.5, 0.75, 1.0, 1.25, 1.5)))
    return F.when(F.col("number") % 2 == 0, F.array(*falling)).otherwise(F.array(*rising))


def demand(weights: Column) -> Column:
    """Knots of the normalised integral: array of (time, share before it, weight there, weight at the next knot)."""
    m = F.size(weights) - 1
    steps = F.sequence(F.lit(1), m)
    area = lambda k: (F.element_at(weights, k) + F.element_at(weights, k + 1)) / F.lit(2.0)
    total = F.aggregate(steps, F.lit(0.0), lambda a, k: a + area(k))
    before = lambda k: F.aggregate(F.filter(steps, lambda j: j < k), F.lit(0.0), lambda a, j: a + area(j)) / total
    scale = m / total
    return F.transform(steps, lambda k: F.struct(((k - 1) / m).alias("time"), before(k).alias("share"), (F.element_at(weights, k) * scale).alias("w"), (F.element_at(weights, k + 1) * scale).alias("next"), (F.lit(1.0) / m).alias("width")))


def invert(knots: Column, share: Column) -> Column:
    """Time at which the cumulative demand reaches ``share`` (0 to 1): a quadratic inside the knot's interval."""
    last = F.element_at(F.filter(knots, lambda k: (k["share"] <= share) | (k["time"] == 0.0)), -1)
    need = F.greatest(share - last["share"], F.lit(0.0))
    bend = (last["next"] - last["w"]) / last["width"]
    root = F.sqrt(F.greatest(last["w"] * last["w"] + 2 * bend * need, F.lit(0.0)))
    step = F.when(last["w"] + root > 0, 2 * need / (last["w"] + root)).otherwise(F.lit(0.0))
    return F.least(last["time"] + F.least(step, last["width"]), F.lit(1.0))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = (5, 2, 1), most: int = 3, schedule: Column | None = None, keep: Sequence[str] | None = None, bits: int | None = None, prefix: str = "") -> DataFrame:
    """One row per document: ``keep`` columns (default: all), size, source_size, target, taken, copies.

    copies: array of (epoch, position, words), of the copies that the mix takes; ``training_order`` sorts them.
    ``prefix`` goes before the five added names, where kept columns may have the same.
    """
    spark = docs.sparkSession
    kept = list(keep if keep is not None else docs.columns)
    if bits is None:  # buckets follow the session's number of partitions
        bits = max(8, (4 * int(spark.conf.get("spark.sql.shuffle.partitions"))).bit_length())
    row = docs.select(*[F.col(f"`{c}`").alias(f"__k{i}") for i, c in enumerate(kept)], F.col(source_col).alias("source"), words_in(text_col).alias("size"), F.xxhash64(F.col(id_col).cast("string"), F.col(text_col), F.lit(1)).alias("__h"), F.col(id_col).alias("__id"))
    row = row.withColumn("__b", F.shiftrightunsigned("__h", 64 - bits))
    sums = row.groupBy("source", "__b").agg(F.sum("size").alias("__n"))
    by_source = targets(sums.groupBy("source").agg(F.sum("__n").alias("source_size")), weights, most)
    by_source = by_source.withColumn("__knots", demand(schedule if schedule is not None else default_schedule()))
    before = Window.partitionBy("source").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.withColumn("__before", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    s, b = offsets.withColumnRenamed("source", "__s"), by_source.withColumnRenamed("source", "__s")
    known = s.join(b, s["__s"].eqNullSafe(b["__s"])).select(s["__s"], "__b", "__before", "source_size", "target", "__knots").withColumnRenamed("__b", "__ob")
    inside = Window.partitionBy("source", "__b").orderBy("__h", "__id", "size").rowsBetween(Window.unboundedPreceding, -1)
    row = row.withColumn("__at", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    row = row.join(known, row["source"].eqNullSafe(known["__s"]) & (row["__b"] == known["__ob"]))
    start = lambda e: F.col("__before") + F.col("__at") + e * F.col("source_size")
    want = F.round("target").cast("long")
    words = lambda e: F.greatest(F.lit(0).cast("long"), F.least(F.col("size"), want - start(e)))
    copies = F.filter(F.transform(F.sequence(F.lit(0), F.lit(most - 1)), lambda e: F.struct(e.cast("int").alias("epoch"), F.when(F.col("target") > 0, invert(F.col("__knots"), start(e) / F.col("target"))).alias("position"), words(e).alias("words"))), lambda c: c["words"] > 0)
    row = row.withColumn("copies", copies.cast(f"array<{COPY}>"))
    taken = F.aggregate("copies", F.lit(0).cast("long"), lambda a, c: a + c["words"])
    return row.select(*[F.col(f"__k{i}").alias(c) for i, c in enumerate(kept)], *[F.col(x).alias(prefix + x) for x in ("size", "source_size", "target")], taken.alias(prefix + "taken"), F.col("copies").alias(prefix + "copies"))


def training_order(mixed: DataFrame, tie: str = "doc_id", prefix: str = "") -> DataFrame:
    """One row per copy, range-sorted by training position."""
    names = [prefix + x for x in ("epoch", "position", "words")]
    rows = mixed.select("*", F.explode(prefix + "copies").alias("__copy")).drop(prefix + "copies")
    rows = rows.withColumns({name: F.col(f"__copy.{field}") for name, field in zip(names, ("epoch", "position", "words"), strict=True)}).drop("__copy")
    return rows.repartitionByRange(names[1], tie, names[0]).sortWithinPartitions(names[1], tie, names[0])


def placed(mixed: DataFrame, tie: str = "doc_id", prefix: str = "") -> DataFrame:
    """``mixed`` with the training order carried out: each copy also has its place in it, from 0, and ``taken`` counts the
    words of the copies that stand there.

    Copies are range-sorted by position and each range numbers its own; a row's copies then come together again.
    """
    copies, taken = prefix + "copies", prefix + "taken"
    rows = materialize(mixed.withColumn("__row", F.monotonically_increasing_id()), "mixed")
    each = rows.select("__row", F.col(tie).alias("__tie"), F.explode(copies).alias("c")).select("__row", "__tie", "c.*")
    order = dense_index(each, ["position", "__tie", "epoch", "__row"], "place")
    back = order.groupBy("__row").agg(F.array_sort(F.collect_list(F.struct("epoch", "position", "words", "place"))).alias("__copies"), F.sum("words").alias("__taken"))
    none = F.array().cast("array<struct<epoch:int,position:double,words:bigint,place:bigint>>")
    new = {copies: F.coalesce("__copies", none), taken: F.coalesce("__taken", F.lit(0).cast("long"))}
    return rows.drop(copies, taken).join(back, "__row", "left").withColumns(new).select(*mixed.columns)


def first_words(text: str | None, n: int) -> str | None:
    """The text up to the end of its ``n``-th word (all of it if there are fewer)."""
    last = next(islice(re.finditer(WORDS, text or ""), max(n - 1, 0), None), None)
    return text if last is None else text[: last.end() if n > 0 else 0]


def cut_copies(order: DataFrame, columns: Sequence[str], text_col: str = "text", length_col: str = "n_chars", prefix: str = "") -> DataFrame:
    """``columns`` of ``training_order``'s rows; a copy of which not all words are taken ends after those."""

    def cut(batches):
        for batch in batches:
            names = batch.schema.names
            words, size, texts = (batch.column(names.index(c)).to_pylist() for c in (prefix + "words", prefix + "size", text_col))
            new = [first_words(t, w) if w < n else t for t, w, n in zip(texts, words, size, strict=True)]
            cols = [batch.column(names.index(c)) for c in columns]
            cols[list(columns).index(text_col)] = pa.array(new, batch.schema.field(text_col).type)
            if length_col in columns:
                at = list(columns).index(length_col)
                old = cols[at].to_pylist()
                cols[at] = pa.array([k if w >= n else len(t) for k, t, w, n in zip(old, new, words, size, strict=True)], cols[at].type)
            yield pa.RecordBatch.from_arrays(cols, names=list(columns))

    return order.mapInArrow(cut, T.StructType([order.schema[c] for c in columns]))
