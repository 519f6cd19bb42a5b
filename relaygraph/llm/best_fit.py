"""Bulk-synchronous best-fit packing of tokenized documents into sequences.

Lengths and gaps are whole numbers up to the capacity, so documents sorted by length and sequences sorted by gap are
runs: a length with its number of pieces, a gap with a range of sequence numbers.  A round takes the longest length
left; a successor sweep finds the runs with the smallest gaps that hold it; pieces that want the same gap are told
apart by their rank, the r-th piece of a length taking the r-th place; gaps are updated; the next round follows.
This is best-fit decreasing, in at most ``capacity`` rounds whatever the number of documents.

Only runs meet on the driver: the histogram of lengths (at most ``capacity`` rows) and the plan, whose size depends on
the capacity alone.  Documents stay distributed: each task ranks its pieces by length as it tokenizes them, offsets
come from (task, length) counts, and each piece reads its place from the plan.

Defined results: null text counts as empty, and an empty text is a piece of one end token; every piece of every row
is placed; repeated rows are packed one by one; an empty table gives no rows.
"""

from __future__ import annotations

import json
import struct
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Cache, materialize, texts_of

#: Fixed value: how byte-level BPE cuts a text before merging.
CUT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class Words(dict):
    """Dictionary that computes missing values. Beyond ``limit`` keys it begins anew and takes from the ones before what is
    asked for again, so frequent words stay; at most twice ``limit`` keys are held. ``make`` gives (value, keep)."""

    def __init__(self, make, limit: int = 400_000):
        super().__init__()
        self.make, self.limit, self.held, self.before = make, limit, 0, {}

    def __missing__(self, key):
        value = self.before.get(key)
        if value is None:
            value, keep = self.make(key)
            if not keep:
                return value
        self.held += 1 + len(key) // 64
        if self.held > self.limit:
            self.before = dict(self)
            self.clear()
            self.held = 1 + len(key) // 64
        self[key] = value
        return value


#: Marks of ASCII: a run of them, without letters, digits or white space, is one cut.
MARKS = "".join(c for c in map(chr, range(33, 127)) if not c.isalnum())


class ByteEncoder:
    """Token ids of whole texts as little-endian unsigned 32-bit bytes, as the tokenizer's file defines them."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tool = Tokenizer.from_file(path)
        with open(path) as f:
            made = json.load(f)
        self.cuts = regex.compile(CUT)
        added = made.get("added_tokens") or []
        pre = made.get("pre_tokenizer") or {}
        #: Cut words can be encoded one by one.
        self.simple = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not made.get("normalizer") and not any(a["lstrip"] or a["rstrip"] or a["single_word"] for a in added)
        self.added = {a["content"]: np.array([a["id"]], "<u4").tobytes() for a in added}
        self.specials = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.cut = Cache(self._model, 300_000)
        self.words = Cache(lambda word: b"".join(map(self.cut.__getitem__, self.cuts.findall(word))), 100_000)
        self.after = Words(self._after, 400_000)
        #: A space before white space, or at the end: there a cut can reach over the space.
        self.odd = regex.compile(r" (?=\s|$)").search
        self.model, self.packs = self.tool.model, [struct.Struct(f"<{n}I").pack for n in range(16)]
        self.bytes = [chr(b) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174 else "" for b in range(256)]
        spare = iter(range(256, 512))
        self.bytes = dict(enumerate(x or chr(next(spare)) for x in self.bytes))

    def _model(self, word: str) -> bytes:
        """One cut word, whose bytes the model knows as visible characters."""
        seen = "\u0120" + word[1:] if word[0] == " " and word[1:].isascii() and word[1:].isalpha() else word.encode().decode("latin-1").translate(self.bytes)
        ids = [t.id for t in self.model.tokenize(seen)]
        return self.packs[len(ids)](*ids) if len(ids) < 16 else struct.pack(f"<{len(ids)}I", *ids)

    def _after(self, word: str) -> tuple[bytes, bool]:
        """A word after a space, and whether to keep it: letters are one cut, and so are marks after them. A single line
        feed is one as well, and what follows it is encoded by itself. What is put together from parts is rarely seen twice."""
        if word.isalpha():
            return self._model(" " + word), True
        if (letters := word.rstrip(MARKS)).isalpha():
            marks = word[len(letters) :]
            return self.after[letters] + self.cut[marks], len(marks) == 1
        left, feed, right = word.partition("\n")
        if left and right and not left[-1].isspace() and not right[0].isspace():
            return self.after[left] + self.cut[feed] + self._begin(right), False
        return b"".join(map(self.cut.__getitem__, self.cuts.findall(" " + word))), True

    def _begin(self, word: str) -> bytes:
        """What no space stands before."""
        if word.isalpha():
            return self.cut[word]
        if (letters := word.rstrip(MARKS)).isalpha():
            return self.cut[letters] + self.cut[word[len(letters) :]]
        return b"".join(map(self.cut.__getitem__, self.cuts.findall(word)))

    def _encode(self, text: str) -> bytes:
        return np.array(self.tool.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, text: str) -> bytes:
        if not self.simple:
            return self._encode(text)
        if self.specials and any(x in text for x in self.added):
            return b"".join(self.added.get(x) or self.encode(x) for x in self.specials.split(text) if x)
        if self.odd(text):
            return b"".join(map(self.cut.__getitem__, self.cuts.findall(text)))
        head, *rest = text.split(" ")  # each space begins a cut, so what stands between spaces is encoded by itself
        return self.words[head] + b"".join(map(self.after.__getitem__, rest))


@lru_cache(maxsize=2)
def encoder(path: str) -> ByteEncoder:
    return ByteEncoder(path)


def cut_pieces(ids: bytes, capacity: int) -> list[tuple[int, int]]:
    """(start, length) in tokens; all but the first piece are full."""
    n = len(ids) // 4
    first = n % capacity or min(n, capacity)
    return [(0, first), *((s, capacity) for s in range(first, n, capacity))]


def pieces(docs: DataFrame, tokenizer: str, end_id: int, capacity: int, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids], __task, __rank): rank counts earlier pieces of that length in the task."""
    kind = docs.schema[id_col].dataType.simpleString()
    names = [id_col, "piece", "start", "length", "ids_crc32", "__task", "__rank", *["ids"] * with_ids]
    end = np.array([end_id], "<u4").tobytes()

    def tokenize(batches):
        tool, task, seen = encoder(tokenizer), TaskContext.get().partitionId(), {}
        for batch in batches:
            rows, ids = [], []
            for i, text in enumerate(texts_of(batch, text_col)):
                b = tool.encode(text or "") + end
                for k, (start, length) in enumerate(cut_pieces(b, capacity)):
                    part = b[4 * start : 4 * (start + length)]
                    rank = seen.get(length, 0)
                    seen[length] = rank + 1
                    rows.append((i, k, start, length, zlib.crc32(part), task, rank))
                    if with_ids:
                        ids.append(np.frombuffer(part, "<u4").astype(np.int32))
            at = np.array(rows, np.int64).reshape(-1, 7)
            cols = [batch.column(0).take(pa.array(at[:, 0])), pa.array(at[:, 1], pa.int32()), *(pa.array(at[:, j]) for j in range(2, 7))]
            yield pa.RecordBatch.from_arrays([*cols, *([pa.array(ids, pa.list_(pa.int32()))] if with_ids else [])], names=names)

    return docs.select(id_col, text_col).mapInArrow(tokenize, f"`{id_col}` {kind}, piece int, start long, length long, ids_crc32 long, `__task` long, `__rank` long" + ", ids array<int>" * with_ids)


def plan(counts: dict[int, int], capacity: int) -> tuple[dict[int, np.ndarray], int]:
    """Places for ``counts`` pieces of each length: length -> rows (first rank, first sequence, offset, pieces a
    sequence takes in turn), by first rank; and the number of sequences."""
    runs: list[tuple[int, int, int]] = []  # (gap, first sequence, sequences), by gap
    used, out = 0, {}
    for length in sorted(counts, reverse=True):
        left, rank, rows, new = counts[length], 0, [], []
        while left:
            i = next((i for i, r in enumerate(runs) if r[0] >= length), None)
            each = (runs[i][0] if i is not None else capacity) // length
            if i is None:
                gap, first, n = capacity, used, -(-left // each)
                used += n
            else:
                gap, first, n = runs.pop(i)
            rows.append((rank, first, capacity - gap, each))
            take = min(left, n * each)
            full, part = divmod(take, each)
            if full:
                new.append((gap - each * length, first, full))
            if part:
                new.append((gap - part * length, first + full, 1))
            if (rest := n - full - bool(part)) > 0:
                new.append((gap, first + full + bool(part), rest))
            rank, left = rank + take, left - take
        runs = sorted([*runs, *(r for r in new if r[0] > 0)])
        out[length] = np.array(rows, np.int64).reshape(-1, 4)
    return out, used


def place(cut: DataFrame, capacity: int, id_col: str = "doc_id") -> DataFrame:
    """Add sequence_id and offset to materialized ``pieces``."""
    by_task = cut.groupBy("__task", "length").agg(F.count("*").alias("__n"))
    counts = {r.length: r.n for r in by_task.groupBy("length").agg(F.sum("__n").alias("n")).collect()}  # at most ``capacity`` rows
    places, _ = plan(counts, capacity)
    before = Window.partitionBy("length").orderBy("__task").rowsBetween(Window.unboundedPreceding, -1)
    offsets = by_task.select("__task", "length", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    ranked = cut.join(offsets, ["__task", "length"]).withColumn("__rank", F.col("__rank") + F.col("__before")).drop("__task", "__before")
    names = [c for c in ranked.columns if c != "__rank"]
    kinds = ", ".join(f"`{c}` {ranked.schema[c].dataType.simpleString()}" for c in names)

    def look_up(batches):
        for batch in batches:
            length, rank = (np.array(batch.column(batch.schema.names.index(c))) for c in ("length", "__rank"))
            seq, off = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for n in np.unique(length):
                own, table = np.flatnonzero(length == n), places[int(n)]
                row = table[np.searchsorted(table[:, 0], rank[own], side="right") - 1]
                k = rank[own] - row[:, 0]
                seq[own], off[own] = row[:, 1] + k // row[:, 3], row[:, 2] + k % row[:, 3] * n
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.names.index(c)) for c in names), pa.array(seq), pa.array(off)], names=[*names, "sequence_id", "offset"])

    return ranked.mapInArrow(look_up, f"{kinds}, sequence_id long, offset long")


def pack(docs: DataFrame, tokenizer: str, end_id: int = 2, capacity: int = 1024, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids], sequence_id, offset) for every piece of every document."""
    cut = materialize(pieces(docs, tokenizer, end_id, capacity, id_col, text_col, with_ids), "pieces")
    names = [id_col, "piece", "start", "length", "ids_crc32", *["ids"] * with_ids, "sequence_id", "offset"]
    return place(cut, capacity, id_col).select(*names)
