"""Gap coding of adjacency lists, as a second compression on top of either graph."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import GroupGraph, LinkGraph
from .groups import SHARE

#: Values that a task holds at once: of the lists that are coded together, and bytes of those that are decoded together.
HELD = 1 << 22


@F.pandas_udf(T.BinaryType())
def _encode(lists: pd.Series) -> pd.Series:
    return lists.map(encode_list)


def encode_list(values) -> bytes:
    """Differences of sorted values, zig-zag for the first, seven bits a byte with a continuation bit."""
    v = np.asarray(values, dtype=np.int64)
    d = np.diff(v, prepend=0)
    u = (d.astype(np.int64) << 1 ^ (d >> 63)).astype(np.uint64)
    size = np.ones(len(u), np.int64)
    top = int(u.max(initial=0))
    for k in range(1, 10):
        if top >> (7 * k) == 0:
            break
        size += u >= np.uint64(1 << (7 * k))
    if top < 128:
        return u.astype(np.uint8).tobytes()
    out = np.zeros(int(size.sum()), np.uint8)
    start = np.cumsum(size) - size
    for k in range(int(size.max(initial=0))):
        on = size > k
        part = (u[on] >> np.uint64(7 * k)) & np.uint64(127)
        out[start[on] + k] = part | np.where(size[on] > k + 1, 128, 0).astype(np.uint64)
    return out.tobytes()


def decode_list(blob: bytes) -> list[int]:
    return decode_lists(np.frombuffer(blob, np.uint8), np.array([0, len(blob)]))[0].tolist()


def decode_lists(b: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of lists whose bytes stand one after the other, the i-th from at[i] to at[i + 1], and where each begins."""
    ends = np.flatnonzero(b < 128)
    starts = np.searchsorted(ends, at)
    if len(ends) == len(b):
        u = b.astype(np.uint64)
    else:
        begins = np.concatenate([[0], ends[:-1] + 1])
        size, u = ends - begins + 1, (b[begins] & 127).astype(np.uint64)
        for k in range(1, int(size.max(initial=1))):
            on = np.flatnonzero(size > k)
            u[on] |= (b[begins[on] + k] & 127).astype(np.uint64) << np.uint64(7 * k)
    values = np.cumsum((u >> np.uint64(1)).astype(np.int64) ^ -(u & np.uint64(1)).astype(np.int64))
    if len(at) > 2:
        before = np.concatenate([[0], values])[starts[:-1]]
        values -= np.repeat(before, np.diff(starts))
    return values, starts


def adjacency(edges: DataFrame) -> DataFrame:
    """(id, out): sorted targets of each node with any."""
    return edges.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("out"))


def encode_gaps(adj: DataFrame) -> DataFrame:
    return adj.select("id", _encode("out").alias("gaps"))


def decode_gaps(coded: DataFrame) -> DataFrame:
    """(id, out) again, a few lists in memory at a time."""

    def decode(batches):
        for batch in batches:
            ids, blobs = batch.column(0), batch.column(1).cast(pa.large_binary())
            ends = np.frombuffer(blobs.buffers()[1], np.int64)[blobs.offset : blobs.offset + len(blobs) + 1] if len(blobs) else np.zeros(1, np.int64)
            data = np.frombuffer(blobs.buffers()[2] or b"", np.uint8)
            i = 0
            while i < len(blobs):
                j = max(i + 1, int(np.searchsorted(ends, ends[i] + HELD, side="right")) - 1)
                values, starts = decode_lists(data[ends[i] : ends[j]], ends[i : j + 1] - ends[i])
                lists = pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(values))
                yield pa.RecordBatch.from_arrays([ids.slice(i, j - i), lists], names=["id", "out"])
                i = j

    return coded.select("id", "gaps").mapInArrow(decode, f"id {coded.schema['id'].dataType.simpleString()}, out array<bigint>")


def encoded(g: LinkGraph) -> DataFrame:
    """(id, gaps) of each node with any targets. Where links follow from groups, a list is coded from its group's and the
    node's other targets; the pairs are not written. About ``SHARE`` lists of a group, fewer of a very large one, are coded
    together, and each such part gets the group's list once.
    """
    if not isinstance(g, GroupGraph):
        return encode_gaps(adjacency(g.edges))
    senders = g.members.filter("side <> 't'").select("id", "grp", "size")
    asks = senders.join(adjacency(g.rest), "id", "full")
    share = F.greatest(F.lit(1), F.least(F.lit(SHARE), F.floor(F.lit(HELD) / F.col("size"))))
    parts = F.ceil(F.col("size") / share).cast("int")
    mine = asks.filter("grp is not null").select("grp", F.pmod(F.xxhash64("id"), parts).cast("int").alias("part"), "id", "out")
    lists = g.members.filter("side <> 's'").groupBy("grp").agg(F.max("size").alias("size"), F.collect_list("id").alias("all"))
    lists = lists.select("grp", F.explode(F.sequence(F.lit(0), parts - 1)).alias("__part"), "all").withColumnRenamed("grp", "__grp")

    def code(own: pa.Table, group: pa.Table) -> pa.Table:
        ids, out = own.column("id").to_numpy(), own.column("out").to_pylist()
        every = np.sort(np.concatenate([x.values.to_numpy() for x in group.column("all")])) if len(group) else np.zeros(0, np.int64)
        blobs = []
        for i, more in zip(ids, out, strict=True):
            v = np.union1d(every, np.array(more, np.int64)) if more else every
            at = np.searchsorted(v, i)
            blobs.append(encode_list(np.delete(v, at) if at < len(v) and v[at] == i else v))
        return pa.table({"id": ids, "gaps": pa.array(blobs, pa.binary())})

    coded = mine.groupBy("grp", "part").cogroup(lists.groupBy("__grp", "__part")).applyInArrow(code, "id long, gaps binary")
    return coded.unionByName(encode_gaps(asks.filter("grp is null").select("id", "out")))
