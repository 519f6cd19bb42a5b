"""Language-model scoring by cross-entropy difference.

Two n-gram models over words, of a target and of the background (all documents), share one vocabulary, one order and
one smoothing: pairs of words are interpolated with single words, and these are smoothed additively over a vocabulary of
one assumed size.  A text ends with an end mark, which is predicted like a word.  A word's loss is its negative log
probability; a document's score is the mean over its words and its end of target loss minus background loss, so low
scores are close to the target.

Documents are dealt into chunks by hashes of id and text.  Each chunk counts its distinct n-grams and sends them, in
slices of the hash range, one row of packed arrays a slice; a task adds up one slice of all chunks.  What only one
chunk holds stays there, as its own counts are already the totals: only totals of n-grams that two or more chunks
share are sent back.  So no n-gram is dropped or cut off, rare ones (most of a large corpus) travel once, and a
frequent one once a chunk.  What is gathered grows with the corpus.  All is one job, and texts are shuffled once.

N-grams are told apart by 48 bits of a hash, or by 64 in corpora of 2^38 characters and more, so that fewer than one
in a few thousand shares its count with another.

Words are what stands between ASCII white space, A-Z lowered.  Defined results: null text counts as empty; texts
without words have 0 tokens and null losses; every input row gives one row and is counted once; without target text
the target model is uniform over the vocabulary.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Cache, texts_of
from .curriculum_mix import words_in

BEGIN, END = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
PACKED = "n int, low binary, high binary, background binary, target binary"
NARROW = 1 << 38


def squeeze(x: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(1).compress(x.tobytes())


def loosen(blob: bytes, kind) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), kind)


def packed(n: int, keys: np.ndarray, counts: np.ndarray, shift: int) -> tuple:
    """Sorted keys as differences, low and high half apart (the high one is mostly zero), and both counts."""
    d = np.diff(keys >> np.uint64(shift), prepend=np.uint64(0))
    return n, (d & np.uint64(0xFFFFFFFF)).astype(np.uint32).tobytes(), squeeze((d >> np.uint64(32)).astype(np.uint32)), squeeze(counts[:, 0].astype(np.int64)), squeeze(counts[:, 1].astype(np.int64))


def unpacked(low: bytes, high: bytes, background: bytes, target: bytes, shift: int) -> tuple[np.ndarray, np.ndarray]:
    d = np.frombuffer(low, np.uint32).astype(np.uint64) + (loosen(high, np.uint32).astype(np.uint64) << np.uint64(32))
    return np.cumsum(d, dtype=np.uint64) << np.uint64(shift), np.stack([loosen(background, np.int64), loosen(target, np.int64)], axis=1)


def _table(rows: list[tuple], names: str) -> pa.Table:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    fields = [x.split() for x in names.split(", ")]
    return pa.table([pa.array([r[i] for r in rows], kinds[k]) for i, (_, k) in enumerate(fields)], names=[x for x, _ in fields])


def pair_keys(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    x = (first ^ (first >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9) + second
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Grams:
    """All single words and pairs of words of some texts.

    lengths: words of each text; singles, pairs: sorted distinct keys; at, pair: for each word and end mark, the
    places of its own key and of the key of it and its predecessor; before: the place of its predecessor's key (the
    end mark's, as often counted, where a text begins).
    """

    def __init__(self, texts, words: Cache, shift: int):
        parts, lengths = [], []
        for text in texts:
            found = (text or "").encode("utf-8", "surrogatepass").lower().split()
            lengths.append(len(found))
            if found:
                parts += [np.fromiter(map(words.__getitem__, found), np.uint64, len(found)), np.array([END])]
        self.lengths = np.array(lengths, np.int64)
        own = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
        previous = np.roll(own, 1)
        mask = ~np.uint64((1 << shift) - 1)
        self.sizes = np.where(self.lengths > 0, self.lengths + 1, 0)
        starts = (np.cumsum(self.sizes) - self.sizes)[self.lengths > 0]
        previous[starts] = BEGIN
        self.singles, self.at = np.unique(own & mask, return_inverse=True)
        self.pairs, self.pair = np.unique(pair_keys(previous, own) & mask, return_inverse=True)
        self.before = np.roll(self.at, 1)
        self.before[starts] = np.searchsorted(self.singles, END & mask)

    def counts(self, hit: np.ndarray) -> list[np.ndarray]:
        """For singles and pairs, how often each occurs in all texts and in those of the target."""
        w = np.repeat(hit, self.sizes).astype(float)
        return [np.stack([np.bincount(at, minlength=len(keys)), np.bincount(at, w, minlength=len(keys))], axis=1).astype(np.int64) for at, keys in ((self.at, self.singles), (self.pair, self.pairs))]


def _read(rows: pa.Table, shift: int) -> tuple[pa.Table, Grams, list[np.ndarray]]:
    """(the chunk's documents, their n-grams and counts); other rows name the target's ids."""
    aim = np.array(rows.column("aim").to_pylist(), bool).reshape(-1)
    wanted = set(rows.column("id").filter(pa.array(aim)).to_pylist())
    docs = rows.select(["id", "text"]).filter(pa.array(~aim))
    grams = Grams((x for b in docs.to_batches() for x in texts_of(b, "text")), Cache(xxhash.xxh3_64_intdigest), shift)
    hit = np.array([x is not None and x in wanted for x in docs.column("id").to_pylist()], bool)
    return docs, grams, grams.counts(hit)


COUNTED = f"slice int, chunk int, {PACKED}"


def _count(rows: pa.Table, slices: int, shift: int) -> pa.Table:
    """One chunk's counts, a row for each slice of the hash range and each order."""
    chunk = rows.column("chunk")[0].as_py()
    _, grams, counts = _read(rows, shift)
    edges = (np.arange(1, slices, dtype=object) * (1 << 64) // slices).astype(np.uint64)
    out = []
    for n, (keys, c) in enumerate(zip((grams.singles, grams.pairs), counts, strict=True), 1):
        cuts = [0, *np.searchsorted(keys, edges).tolist(), len(keys)]
        out += [(s, chunk, *packed(n, keys[a:b], c[a:b], shift)) for s, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if b > a]
    return _table(out, COUNTED)


TOTALS = f"chunk int, {PACKED}"


def _add(rows: pa.Table, shift: int) -> pa.Table:
    """Totals of one slice: to each chunk those of its n-grams that other chunks have too."""
    out = []
    order, chunk = (np.array(rows.column(c)) for c in ("n", "chunk"))
    blobs = [rows.column(c) for c in ("low", "high", "background", "target")]
    for n in np.unique(order):
        own = np.flatnonzero(order == n)
        parts = [unpacked(*(c[int(i)].as_py() for c in blobs), shift) for i in own]
        distinct, at, many = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True, return_counts=True)
        rest = np.concatenate([c for _, c in parts]).astype(float)
        total = np.stack([np.bincount(at, rest[:, j], len(distinct)) for j in (0, 1)], axis=1).astype(np.int64)
        shared, place = many > 1, 0
        for i, (k, _) in zip(own, parts, strict=True):
            mine = at[place : place + len(k)]
            place += len(k)
            mine = mine[shared[mine]]
            if len(mine):
                out.append((int(chunk[i]), *packed(int(n), distinct[mine], total[mine], shift)))
    return _table(out, TOTALS)


def _score(rows: pa.Table, shared: pa.Table, sizes: tuple[int, int], vocabulary: int, weight: float, add: float, shift: int) -> pa.Table:
    """Losses of one chunk's documents, from its own counts and the totals of what it shares with other chunks."""
    if not rows.num_rows:
        return pa.table({"id": rows.column("id"), "n_tokens": pa.array([], pa.int64()), "target_loss": pa.array([], pa.float64()), "background_loss": pa.array([], pa.float64())})
    docs, grams, counts = _read(rows, shift)
    for r in range(shared.num_rows):
        n, *blobs = (shared.column(c)[r].as_py() for c in ("n", "low", "high", "background", "target"))
        keys, total = unpacked(*blobs, shift)
        counts[n - 1][np.searchsorted((grams.singles, grams.pairs)[n - 1], keys)] = total
    single, pair = counts
    p = (single[grams.at] + add) / (np.array(sizes) + add * vocabulary)
    context = single[grams.before]
    p = np.where(context > 0, weight * pair[grams.pair] / np.maximum(context, 1) + (1 - weight) * p, p)
    sums = np.concatenate([np.zeros((1, 2)), np.cumsum(-np.log(p), axis=0)])
    ends = np.cumsum(grams.sizes)
    mean = (sums[ends] - sums[ends - grams.sizes]) / np.maximum(grams.sizes, 1)[:, None]
    none = grams.lengths == 0
    return pa.table({"id": docs.column("id"), "n_tokens": pa.array(grams.lengths), "target_loss": pa.array(mean[:, 1], mask=none), "background_loss": pa.array(mean[:, 0], mask=none)})


def cross_entropy_difference(docs: DataFrame, target_ids: DataFrame, id_col: str = "doc_id", text_col: str = "text", weight: float = 0.8, add: float = 0.1, vocabulary: int = 1 << 20, chunk_chars: int = 8_000_000) -> DataFrame:
    """(id, n_tokens, target_loss, background_loss, score) for each row.

    ``target_ids`` has the ids of the documents that make up the target; ``vocabulary`` is the number of words that
    both models reckon with, of which each gets ``add`` in the counts of single words.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    goal = target_ids.select(F.col(id_col).cast(kind).alias("id")).filter("id is not null").distinct()
    long = docs.select(F.col(id_col).alias("id"), F.length(text_col).alias("n"), words_in(text_col).alias("w")).join(goal.withColumn("hit", F.lit(1)), "id", "left")
    tokens = F.when(F.col("w") > 0, F.col("w") + 1).otherwise(0)
    chars, *sizes = (int(x or 0) for x in long.agg(F.sum("n"), F.sum(tokens), F.sum(F.when(F.col("hit") == 1, tokens))).first())
    chunks = max(1, -(-chars // chunk_chars))
    slices, shift, near = -(-chunks // 3), 16 if chars < NARROW else 0, min(chunks, 16)
    #: Rows with one id spread over ``near`` chunks, to all of which its place in the target is told; null ids over all.
    home, deal = F.xxhash64(F.col("id").cast("string")), F.xxhash64("text")
    chunk = F.when(F.col("id").isNull(), F.pmod(deal, F.lit(chunks))).otherwise(F.pmod(F.pmod(home, F.lit(chunks)) + F.pmod(deal, F.lit(near)), F.lit(chunks)))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).select(chunk.cast("int").alias("chunk"), "id", "text", F.lit(False).alias("aim"))
    told = F.explode(F.transform(F.sequence(F.lit(0), F.lit(near - 1)), lambda i: F.pmod(F.pmod(home, F.lit(chunks)) + i, F.lit(chunks)).cast("int")))
    rows = rows.unionByName(goal.select(told.alias("chunk"), "id", F.lit(None).cast("string").alias("text"), F.lit(True).alias("aim")))
    counted = rows.groupBy("chunk").applyInArrow(lambda d: _count(d, slices, shift), COUNTED)
    totals = counted.groupBy("slice").applyInArrow(lambda d: _add(d, shift), TOTALS)
    out = rows.groupBy("chunk").cogroup(totals.groupBy("chunk")).applyInArrow(lambda d, m: _score(d, m, sizes, vocabulary, weight, add, shift), f"id {kind}, n_tokens long, target_loss double, background_loss double")
    return out.select(F.col("id").alias(id_col), "n_tokens", "target_loss", "background_loss", (F.col("target_loss") - F.col("background_loss")).alias("score"))
