"""Quality classifier: a sparse rule ensemble over text statistics.

Shallow boosted trees are grown on the statistics of labelled texts; every path from a root to a node is a rule, a
conjunction of thresholds.  Lasso-penalised logistic regression over the rules (and the clipped, scaled statistics)
leaves few of them with a weight; those are compiled into one Spark column expression.

Training reads at most ``sample`` labelled rows (a documented bound; those with the smallest hashes); scoring reads
every whole text.  Defined results: null text counts as empty; empty texts get the score of zero statistics; if there
are no labels of both kinds the score is the share of label 1 (0.5 without labels).
"""

from __future__ import annotations

from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import texts_of

#: Classes of bytes that are counted.
CLASSES = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", "digit": b"0123456789", "bang": b"!?", "stop": b".,;:", "symbol": b"#$%&*|<>{}[]~^=+_\\/@`", "quote": b"\"'()-", "newline": b"\n", "low": bytes(range(128)),
}
STATS = ("n_bytes", "n_words", "word_length", "longest_word", *(f"{k}_share" for k in CLASSES), "repeat_share", "variety", "local_variety", "line_variety", "line_words")


def statistics(text: str | None) -> list[float]:
    """The values of ``STATS`` for one whole text."""
    b = (text or "").encode("utf-8", "surrogatepass")
    words, lines = b.split(), b.split(b"\n")
    n, m, size = len(words), len(lines), max(len(b), 1)
    local = [len(set(words[i : i + 50])) / len(words[i : i + 50]) for i in range(0, n, 50)]
    return [
        float(len(b)), float(n), (len(b) - b.count(b" ")) / max(n, 1), float(len(max(words, key=len, default=b""))),
        *((len(b) - len(b.translate(None, x))) / size for x in CLASSES.values()),
        sum(map(eq, words, words[1:])) / max(n, 1), len(set(words)) / max(n, 1), sum(local) / max(len(local), 1), len(set(lines)) / m, n / m,
    ]


def with_statistics(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    kind = docs.schema[id_col].dataType.simpleString()

    def measure(batches):
        for batch in batches:
            rows = np.array([statistics(x) for x in texts_of(batch, text_col)]).reshape(-1, len(STATS))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(rows[:, i]) for i in range(len(STATS)))], names=[id_col, *STATS])

    return docs.select(id_col, text_col).mapInArrow(measure, f"`{id_col}` {kind}, " + ", ".join(f"{x} double" for x in STATS))


Rule = tuple[tuple[int, bool, float], ...]


@dataclass
class RuleModel:
    """rules: (conditions (statistic, above, threshold), weight); linear: (statistic, low, high, weight)."""

    bias: float
    rules: list[tuple[Rule, float]]
    linear: list[tuple[int, float, float, float]]

    def logit(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.bias)
        for rule, w in self.rules:
            z += w * holds(rule, x)
        for i, low, high, w in self.linear:
            z += w * (np.clip(x[:, i], low, high) - low) / max(high - low, 1e-12)
        return z

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.logit(x)))

    def column(self, prefix: str | None = None) -> Column:
        """The score as a Spark expression over the statistics' columns (or ``prefix`` and their number)."""
        stat = lambda i: F.col(STATS[i] if prefix is None else f"{prefix}{i}")
        z = F.lit(self.bias)
        for rule, w in self.rules:
            met = F.lit(True)
            for i, above, at in rule:
                met = met & ((stat(i) > at) if above else (stat(i) <= at))
            z = z + F.when(met, F.lit(w)).otherwise(F.lit(0.0))
        for i, low, high, w in self.linear:
            z = z + F.lit(w / max(high - low, 1e-12)) * (F.least(F.greatest(stat(i), F.lit(low)), F.lit(high)) - F.lit(low))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    met = np.ones(len(x), bool)
    for i, above, at in rule:
        met &= (x[:, i] > at) if above else (x[:, i] <= at)
    return met


def grow(x: np.ndarray, binned: np.ndarray, cuts: list[np.ndarray], grad: np.ndarray, hess: np.ndarray, depth: int, least: int, path: Rule = ()) -> list[tuple[Rule, np.ndarray, float]]:
    """All nodes of a tree below ``path`` as (rule, rows, value); rows index ``x``."""
    rows = np.flatnonzero(holds(path, x)) if path else np.arange(len(x))
    g, h = grad[rows].sum(), hess[rows].sum()
    nodes = [(path, rows, float(-g / (h + 1.0)))]
    if not depth or len(rows) < 2 * least:
        return nodes
    best = (1e-6, None)
    for i, c in enumerate(cuts):
        if not len(c):
            continue
        b = binned[rows, i]
        gs, hs, ns = (np.cumsum(np.bincount(b, w, len(c) + 1))[:-1] for w in (grad[rows], hess[rows], None))
        gain = gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1)
        gain[(ns < least) | (len(rows) - ns < least)] = -1
        if (k := int(gain.argmax())) >= 0 and gain[k] > best[0]:
            best = (gain[k], (i, float(c[k])))
    if best[1]:
        for above in (False, True):
            nodes += grow(x, binned, cuts, grad, hess, depth - 1, least, (*path, (best[1][0], above, best[1][1])))
    return nodes


def train(x: np.ndarray, y: np.ndarray, trees: int = 30, depth: int = 3, least: int = 10, rate: float = 0.3, penalty: float = 2e-4, seed: int = 5) -> RuleModel:
    """Rules from boosted trees on random halves, then proximal-gradient lasso logistic regression."""
    share = min(max(float(y.mean()), 1e-6), 1 - 1e-6) if len(y) else 0.5
    if len(set(y.tolist())) < 2:
        return RuleModel(float(np.log(share / (1 - share))), [], [])
    rng = np.random.default_rng(seed)
    cuts = [np.unique(np.quantile(c, np.linspace(0.01, 0.99, 60)))[:-1] for c in x.T]
    binned = np.stack([np.searchsorted(c, v, side="left") for c, v in zip(cuts, x.T, strict=True)], axis=1)
    z, rules = np.full(len(y), np.log(share / (1 - share))), {}
    for _ in range(trees):
        own = np.sort(rng.choice(len(y), max(2, len(y) // 2), replace=False))
        p = 1 / (1 + np.exp(-z))
        nodes = grow(x[own], binned[own], cuts, (p - y)[own], (p * (1 - p))[own], depth, least)
        parents = {r[:-1] for r, _, _ in nodes if r}
        for rule, _, value in nodes:
            if rule:
                rules.setdefault(tuple(sorted(rule)), None)
            if rule not in parents:
                z += rate * value * holds(rule, x)
    rules = list(rules)
    low, high = np.quantile(x, 0.02, axis=0), np.quantile(x, 0.98, axis=0)
    a = np.column_stack([np.stack([holds(r, x) for r in rules], axis=1).astype(float) if rules else np.zeros((len(y), 0)), (np.clip(x, low, high) - low) / np.maximum(high - low, 1e-12)])
    w, v, bias, t = np.zeros(a.shape[1]), np.zeros(a.shape[1]), float(np.log(share / (1 - share))), 1.0
    vb, step = bias, 4 / max(np.linalg.norm(a.T @ a / len(y), 2) + 1, 1e-9)
    for _ in range(600):
        err = 1 / (1 + np.exp(-(a @ v + vb))) - y
        new = v - step * (a.T @ err) / len(y)
        new = np.sign(new) * np.maximum(np.abs(new) - step * penalty, 0)
        nb, nt = vb - step * err.mean(), (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, vb = new + (t - 1) / nt * (new - w), nb + (t - 1) / nt * (nb - bias)
        w, bias, t = new, nb, nt
    k = len(rules)
    return RuleModel(float(bias), [(r, float(c)) for r, c in zip(rules, w[:k], strict=True) if c], [(i, float(low[i]), float(high[i]), float(c)) for i, c in enumerate(w[k:]) if c])


def fit(docs: DataFrame, labels: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = 6000, **options) -> RuleModel:
    """Train on at most ``sample`` of the rows of ``labels`` where ``learn`` (over the id) holds."""
    rows = labels.filter(learn & F.col(label_col).isin(0, 1)).select(F.col(id_col).alias("i"), F.col(label_col).alias("y"))
    chosen = rows.groupBy("i").agg(F.max("y").alias("y")).orderBy(F.xxhash64(F.col("i").cast("string")), "i").limit(sample).collect()
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    few = spark.createDataFrame([(r.i, int(r.y)) for r in chosen], f"`{id_col}` {kind}, `__y` int")  # at most ``sample`` rows
    known = docs.select(id_col, text_col).join(F.broadcast(few), id_col)
    texts = with_statistics(known, id_col, text_col).join(F.broadcast(few), id_col)
    texts = texts.dropDuplicates([id_col])  # one row an id, so at most ``sample`` rows meet on the driver
    got = np.array([tuple(r) for r in texts.select(*STATS, "__y").collect()], dtype=float).reshape(-1, len(STATS) + 1)
    got = got[np.lexsort(got.T)]  # the order of rows from the cluster doesn't matter
    return train(got[:, :-1], got[:, -1], **options)


def score(docs: DataFrame, model: RuleModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, the statistics, score) for each row; one pass, no shuffle."""
    return with_statistics(docs, id_col, text_col).withColumn("score", model.column())


def keep_good(docs: DataFrame, model: RuleModel, least: float, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` with a score of at least ``least``, with all their columns and no others."""
    tag = "__s"
    while any(c.startswith(tag) for c in docs.columns):
        tag += "_"
    extra = [f"{tag}{i}" for i in range(len(STATS))]
    schema = T.StructType([*docs.schema.fields, *(T.StructField(x, T.DoubleType()) for x in extra)])

    def measure(batches):
        for batch in batches:
            rows = np.array([statistics(x) for x in texts_of(batch, text_col)]).reshape(-1, len(STATS))
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(rows[:, i]) for i in range(len(STATS)))], names=[*batch.schema.names, *extra])

    measured = docs.mapInArrow(measure, schema)
    return measured.filter(model.column(tag) >= least).select(*docs.columns)
