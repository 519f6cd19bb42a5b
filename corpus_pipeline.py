"""A corpus pipeline of five stages: quality, near duplicates, secrets, mixture, packing.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept and returns the columns of documents
(the last one: places in sequences).  ``run`` writes what each stage returns and reads it again for the next one.

Stages hand whole texts to Python in small Arrow batches (``BATCH`` rows): a batch is held several times at once, in
buffers of the JVM and of Python that stay with the process. The setting stays in the session, as a stage's plan runs later.
"""

from __future__ import annotations

import functools

from relaygraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from relaygraph.llm import best_fit, curriculum_mix, minhash_join, quality_rules, secret_scan
from relaygraph.llm.common import materialize, remainder

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
BATCH = 512


def small_batches(stage):
    """Decorator: Arrow batches have ``BATCH`` rows at most, or fewer where the session says so."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        key = "spark.sql.execution.arrow.maxRecordsPerBatch"
        now = int(spark.conf.get(key))
        spark.conf.set(key, str(min(now, BATCH) if now > 0 else BATCH))
        return stage(spark, docs, sf_dir)

    return run


@small_batches
def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects (score under 0.3) go; texts are measured once, columns stay.

    Null and empty texts are scored like any other; repeated rows share their fate; without labels of both kinds all
    rows get one score, so all stay or all go; an empty table gives an empty one.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality_rules.fit(docs, labels, remainder("doc_id", 5) != 0)
    return quality_rules.keep_good(docs, model, 0.3)


@small_batches
def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one with the smallest id.

    Rows that share an id but not their text are different documents: all rows of a kept id with different texts stay,
    equal rows leave one. Null ids, and texts without words, are in no group and stay; an empty table stays empty.
    """
    found = minhash_join.near_duplicates(docs, 75).filter("kept and doc_id is not null").select("doc_id").distinct()
    known = docs.filter("doc_id is not null").join(found, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    return known.select(*docs.columns).unionByName(docs.filter("doc_id is null"))


@small_batches
def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every span that is found is replaced by its kind; n_chars follows the text. All rows stay; null and empty texts,
    and texts without spans, stay as they are; an empty table stays empty."""
    return secret_scan.redacted(docs)


@small_batches
def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Copies that the mix takes, in training order: documents can go or come up to three times, and the copy that
    reaches its source's target ends there.

    Null and empty texts have no words, so no copy of them is taken; a null source is a source of its own; repeated
    rows are mixed one by one; an empty table gives an empty one.
    """
    p = "__mix_"
    while any(c.startswith(p) for c in docs.columns):
        p += "_"
    return curriculum_mix.cut_copies(curriculum_mix.training_order(curriculum_mix.mix(docs, prefix=p), prefix=p), docs.columns, prefix=p)


@small_batches
def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces in sequences of at most 1024 tokens. A null or empty text is a piece of one end token;
    repeated rows are packed one by one; an empty table gives no rows."""
    return best_fit.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixture", mixture), ("packing", packing)]

#: Trained models, signatures and tokenizers cannot be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
