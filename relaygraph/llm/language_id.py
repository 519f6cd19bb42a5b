"""Language identification: averaged hashed subword embeddings and a linear softmax, trained by SGD in numpy.

Each word gives itself and its character 3- and 4-grams (with word ends marked), hashed into 65,536 rows of an
embedding table.  A text is the average of its features' embeddings; a linear layer and a softmax follow.  As both
layers are linear, prediction reads a table of the features' shares in the logits.  Features of a whole text are
hashed by array operations, with no loop over words.

Training reads the whole texts of at most ``sample`` labelled rows (a documented bound; the rows with the smallest
hashes), which meet on the driver; prediction reads every whole text.  A tenth of the sample calibrates: a temperature is fitted to it, and the rejection threshold
is the smallest score above which its predictions reach ``precision``.

Defined results: text null or without a letter gives ``und`` with score 0; no labelled rows give ``und`` for all;
ties between languages go to the first by code point.  lang, source and doc_id never enter a prediction.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import texts_of

BUCKETS = 1 << 16
STEP = 1 << 20


@lru_cache(maxsize=1)
def letters() -> np.ndarray:
    """Which code points are letters."""
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def features(text: str) -> np.ndarray:
    """Bucket numbers of all words and of all 3- and 4-grams inside words with their ends marked."""
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    s = np.zeros(len(codes) + 3, np.uint32)
    s[1 : len(codes) + 1] = np.where(letters()[codes], codes, 0)
    x = [s[i : len(s) - 3 + i] * np.uint32(m) for i, m in enumerate((2654435761, 2246822519, 3266489917, 668265263))]
    inner = s[1:-2] != 0
    three = (x[0] ^ x[1] ^ x[2]) * np.uint32(374761393)
    four = (three ^ x[3]) * np.uint32(2246822519)
    begins = np.flatnonzero(inner & (s[:-3] == 0))
    if not len(begins):
        return np.zeros(0, np.int64)
    where = np.arange(len(inner), dtype=np.uint32)
    place = where - np.concatenate([np.zeros(begins[0]), np.repeat(begins, np.diff(begins, append=len(inner)))]).astype(np.uint32)
    mixed = np.where(inner, (s[1:-2] * np.uint32(2654435761) + place * np.uint32(40503)) * np.uint32(3266489917), 0).astype(np.uint32)
    words = np.add.reduceat(mixed ^ (mixed >> np.uint32(15)), begins, dtype=np.uint32) * np.uint32(668265263)
    found = np.concatenate([three[inner], four[inner & (s[2:-1] != 0)], words])
    return (found >> np.uint32(16)).astype(np.int64)


@dataclass
class LanguageModel:
    langs: list[str]
    table: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0
    threshold: float = 0.0
    shares: np.ndarray = field(default=None, repr=False, compare=False)

    def frozen(self) -> "LanguageModel":
        """For prediction only: the product of both layers, C numbers a bucket."""
        return LanguageModel(self.langs, None, None, self.bias, self.temperature, self.threshold, self.table @ self.weights)

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.langs or not any(map(str.isalpha, text)):
            return "und", 0.0
        shares = self.shares if self.shares is not None else self.table @ self.weights
        total, n = np.zeros(len(self.langs)), 0
        for at in range(0, len(text), STEP):  # memory stays bounded for very long texts
            ids = features(text[at : at + STEP])
            total += shares[ids].sum(axis=0)
            n += len(ids)
        p = softmax((self.bias + total / max(n, 1))[None] / self.temperature)[0]
        best = int(p.argmax())
        return self.langs[best], float(p[best])


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def train(texts: list[str], langs: list[str], dim: int = 16, window: int = 400, epochs: int = 4, rate: float = 4.0, precision: float = 0.99, seed: int = 7) -> LanguageModel:
    """SGD over all windows of ``window`` characters of the texts; every tenth text only calibrates."""
    names = sorted(set(langs))
    rng = np.random.default_rng(seed)
    model = LanguageModel(names, rng.uniform(-1, 1, (BUCKETS, dim)) / dim, np.zeros((dim, len(names))), np.zeros(len(names)))
    parts, y, weight = [], [], []
    for k, (text, lang) in enumerate(zip(texts, langs, strict=True)):
        if k % 10 != 9:
            own = [ids.astype(np.uint16) for at in range(0, len(text), window) if len(ids := features(text[at : at + window]))]
            parts += own
            y += [names.index(lang)] * len(own)
            weight += [len(own) ** -0.5] * len(own)  # long texts count more than short ones, but not in proportion
    y, weight = np.array(y, dtype=int), np.array(weight) / max(np.mean(weight) if weight else 1.0, 1e-12)
    for epoch in range(epochs):
        order = rng.permutation(len(parts))
        for lo in range(0, len(order), 64):
            own = order[lo : lo + 64]
            n = np.array([len(parts[i]) for i in own])
            ids, share = np.concatenate([parts[i] for i in own]), np.repeat(1 / n, n)
            hidden = np.add.reduceat(model.table[ids] * share[:, None], np.cumsum(n) - n)
            err = softmax(hidden @ model.weights + model.bias)
            err[np.arange(len(own)), y[own]] -= 1
            err *= weight[own][:, None]
            step = rate * (1 - epoch / epochs)
            pull = np.repeat(step * (err @ model.weights.T), n, axis=0) * share[:, None]
            model.weights -= step / len(own) * hidden.T @ err
            model.bias -= 0.1 * step / len(own) * err.sum(axis=0)
            rows, at = np.unique(ids, return_inverse=True)
            model.table[rows] -= np.stack([np.bincount(at, pull[:, d], len(rows)) for d in range(dim)], axis=1)
    calibrate(model, texts[9::10], langs[9::10], precision)
    return model.frozen()


def calibrate(model: LanguageModel, texts: list[str], langs: list[str], precision: float) -> None:
    """Temperature by likelihood on a grid, then the rejection threshold for ``precision``."""
    if not texts:
        return

    model.shares = model.table @ model.weights
    model.temperature = 1.0
    logits = np.array([model.bias + (model.shares[ids].mean(axis=0) if len(ids := features(x)) else 0) for x in texts])
    y = np.array([model.langs.index(x) for x in langs])
    loss = {t: -np.log(np.maximum(softmax(logits / t)[np.arange(len(y)), y], 1e-12)).sum() for t in (0.1, 0.2, 0.35, 0.5, 0.7, 1.0, 1.4, 2.0)}
    model.temperature = min(loss, key=loss.get)
    p = softmax(logits / model.temperature)
    order = np.argsort(-p.max(axis=1), kind="stable")
    right = np.cumsum((p.argmax(axis=1) == y)[order]) / np.arange(1, len(y) + 1)
    good = np.flatnonzero(right >= precision)
    model.threshold = float(p.max(axis=1)[order][good[-1]]) if len(good) else 1.0


def fit(docs: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = 3000, **options) -> LanguageModel:
    """Train on at most ``sample`` rows of ``docs`` where ``learn`` holds and text and lang are not null."""
    rows = docs.filter(learn & F.col(text_col).isNotNull() & F.col(lang_col).isNotNull())
    ids = rows.select(F.xxhash64(F.col(id_col).cast("string"), lang_col).alias("h"), F.col(id_col).alias("i")).orderBy("h", "i").limit(sample)
    most = ids.agg(F.max("h")).first()[0]
    if most is None:
        return LanguageModel([], None, None, np.zeros(0))
    h = F.xxhash64(F.col(id_col).cast("string"), lang_col)
    got = rows.filter(h <= F.lit(most)).select(h.alias("h"), F.col(text_col).alias("t"), F.col(lang_col).alias("l")).orderBy("h", "t").limit(sample).collect()
    return train([r.t for r in got], [r.l for r in got], **options)


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text", reject: bool = True) -> DataFrame:
    """(id, lang_pred, score, rejected): with ``reject``, texts under the calibrated threshold get ``und``."""
    kind = docs.schema[id_col].dataType.simpleString()
    names = [id_col, "lang_pred", "score", "rejected"]

    def predict(batches):
        for batch in batches:
            found = [model.predict(x) for x in texts_of(batch, text_col)]
            low = [p < model.threshold for _, p in found]
            langs = ["und" if reject and x else lang for (lang, _), x in zip(found, low, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array([p for _, p in found], pa.float64()), pa.array(low, pa.bool_())], names=names)

    return docs.select(id_col, text_col).mapInArrow(predict, f"`{id_col}` {kind}, lang_pred string, score double, rejected boolean")
