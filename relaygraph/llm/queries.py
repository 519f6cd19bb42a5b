"""One query for each operator, over its whole table; digest columns are derived here."""

from __future__ import annotations

from relaygraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import best_fit, cross_entropy, curriculum_mix, language_id, minhash_join, quality_rules, secret_scan, token_counts, vector_dedup, vector_search
from .common import remainder


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(read(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op2_vector_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_dedup.near_vectors(read(spark, sf_dir, "embeddings"), 0.93)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    model = language_id.fit(docs, remainder("doc_id", 4) != 2)
    held = F.coalesce(remainder("doc_id", 4) == 2, F.lit(False)).alias("held_out")
    return language_id.identify(docs, model, reject=False).select("doc_id", held, "lang_pred", "score", "rejected")


def op4_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_fit.pack(read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.secret_spans(read(spark, sf_dir, "documents")).select("doc_id", "spans")
    of = lambda *kinds: F.filter("spans", lambda s: s["kind"].isin(*kinds))
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in secret_scan.BASE]
    return found.select("doc_id", *counts, F.sha2(text(of(*secret_scan.BASE)), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"))


def op6_minhash_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash_join.near_duplicates(read(spark, sf_dir, "documents"), 75)


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    model = quality_rules.fit(docs, read(spark, sf_dir, "labels"), remainder("doc_id", 5) != 0)
    held = F.coalesce(remainder("doc_id", 5) == 0, F.lit(False)).alias("held_out")
    return quality_rules.score(docs, model).select("doc_id", held, "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op8_curriculum_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = curriculum_mix.placed(curriculum_mix.mix(read(spark, sf_dir, "documents"), keep=["doc_id"]))
    each = lambda name: F.transform("copies", lambda c: c[name])
    return mixed.select("doc_id", "size", "source_size", "target", "taken", each("position").alias("positions"), each("place").alias("places"))


def op9_cross_entropy(spark: SparkSession, sf_dir: str) -> DataFrame:
    good = read(spark, sf_dir, "labels").filter("quality = 1").select("doc_id")
    return cross_entropy.cross_entropy_difference(read(spark, sf_dir, "documents"), good)


def op10_dimension_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings")
    return vector_search.nearest(rows, rows.filter(F.col("vec_id") % 50 == 0))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    own = (op1_token_counts, op2_vector_dedup, op3_language_id, op4_best_fit, op5_secret_scan, op6_minhash_join, op7_quality_rules, op8_curriculum_mix, op9_cross_entropy, op10_dimension_scan, pipeline)
    return {f.__name__: f for f in own}


#: Both compare all rows directly, without cells or signatures. DuckDB cannot tokenize, train or hash as the other
#: operators do; ``op10`` finds a share of the exact neighbours. Tests hold those against brute force.
GROUPS = "reach AS (SELECT DISTINCT {id} AS id, {id} AS c FROM {rows} UNION SELECT p.b, r.c FROM reach r JOIN pairs p ON p.a = r.id), comp AS (SELECT id, min(c) AS c FROM reach GROUP BY 1)"
SQL: dict[str, str] = {
    "op2_vector_dedup": f"""WITH RECURSIVE good AS MATERIALIZED (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings
    WHERE label IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
pairs AS MATERIALIZED (SELECT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.label = b.label AND len(a.v) = len(b.v) AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.v, b.v) >= 0.93),
{GROUPS.format(id="vec_id", rows="embeddings")}
SELECT vec_id, coalesce(n, 0) AS n_links, c AS component_id, vec_id = c AS kept FROM embeddings JOIN comp ON id = vec_id LEFT JOIN (SELECT a, count(*) AS n FROM pairs GROUP BY 1) ON a = vec_id""",
    "op6_minhash_join": f"""WITH RECURSIVE words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS MATERIALIZED (SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM words),
one AS MATERIALIZED (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets),
close AS (SELECT x.doc_id AS a, y.doc_id AS b FROM one x JOIN one y ON x.g = y.g AND x.doc_id < y.doc_id AND 4 * least(x.n, y.n) >= 3 * greatest(x.n, y.n) GROUP BY 1, 2, x.n, y.n HAVING 100 * count(*) >= 75 * (x.n + y.n - count(*))),
pairs AS MATERIALIZED (SELECT a, b FROM close UNION ALL SELECT b, a FROM close),
{GROUPS.format(id="doc_id", rows="documents")}
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, c AS component_id, doc_id = c AS kept FROM sets JOIN comp ON id = doc_id""",
}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
