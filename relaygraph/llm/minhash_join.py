"""MinHash near-dedup by a multi-index Hamming join.

A document's set holds its distinct 5-word shingles (as 64-bit hashes).  Its signature has ``LANES`` b-bit lanes, the
low 16 bits of as many min-hashes, cut into chunks of four lanes.  Two signatures that differ in fewer than twice as
many lanes as there are chunks agree, by pigeonhole, on some chunk but for one lane at most; enumerating the lane that
is left out gives four keys a chunk, and such a pair shares a key.  (With J >= 0.75 a pair shares none with
probability under 2e-6.)  A companion of 1,024 one-bit min-hashes rejects most unlike pairs inside the join: a pair
with J >= 0.75 differs in more than ``COMPANION`` bits with probability under 4e-6.  A pair that shares several keys
is made at the first of them only.

Equal sets are folded into one representative first.  Links are then confirmed on full sets in two passes: every
member of a key with the key's smallest member, which joins large groups of copies by few pairs; then all pairs of a
key whose members are still in different components.  No link between different texts can be lost by that, as pairs
that are left out are connected already.  A key of very many members is compared block against block, and a
document of very many pairs sends its text once for each few hundred of them.

Defined results: null or wordless text has an empty set and links with nothing; fewer words than five make one
shingle of the whole sequence; repeated rows share their component; a null id links with nothing and is kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from ..storage import settings, tidy
from .common import Cache, materialize, texts_of

WIDTH, LANES, CHUNK, BITS, COMPANION = 5, 40, 4, 1024, 176
SHARE = 75
#: Pairs of one document that one copy of its text serves; members of one key that meet in one task.
ROOM, BLOCK = 512, 8192
#: Joins with the texts first drop, by a Bloom filter over the ids asked for (8 MB at most), the texts that no pair asks
#: for, so that only the others are shuffled. The join decides; the filter only spares it rows.
BLOOM = "spark.sql.optimizer.runtime.bloomFilter."
ASKED_ONLY = {f"{BLOOM}enabled": "true", f"{BLOOM}applicationSideScanSizeThreshold": "0", f"{BLOOM}creationSideThreshold": "1TB"}


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_FACTORS = (_mix(np.arange(1, LANES + BITS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)


def word_hash(word: bytes) -> int:
    return xxhash.xxh3_64_intdigest(word)


def shingles(text: str | None, words: dict) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's shingles."""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: only A-Z, only ASCII white space
    h = np.fromiter(map(words.__getitem__, found), np.uint64, len(found))
    n = max(len(h) - WIDTH + 1, 1) if len(h) else 0
    if not n:
        return np.zeros(0, np.uint64)
    width = min(WIDTH, len(h))
    x = np.full(n, width, np.uint64)
    for i in range(width):
        x = _mix(x * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n])
    return np.unique(x)


def signature(s: np.ndarray) -> np.ndarray:
    """Min-hashes (32 bits) of a set, in blocks that stay in the processor's cache."""
    low = (s >> np.uint64(17)).astype(np.uint32)
    best = np.full(len(_FACTORS), np.uint32(0xFFFFFFFF))
    for at in range(0, len(low), 128):
        np.minimum(best, (low[at : at + 128, None] * _FACTORS).min(axis=0), out=best)
    return best


def _sketch(batches, id_col: str, text_col: str):
    words = Cache(word_hash)
    for batch in batches:
        n, keys, lanes, bits = [], [], [], []
        for text in texts_of(batch, text_col):
            s = shingles(text, words)
            n.append(len(s))
            keys.append((xxhash.xxh3_64_intdigest(s.tobytes()), xxhash.xxh64_intdigest(s.tobytes())))
            m = _mix(signature(s).astype(np.uint64) + np.uint64(1))
            lanes.append(m[:LANES].astype("<u2").view(np.int64))
            bits.append(np.packbits((m[LANES:] & np.uint64(1)).astype(np.uint8)).view(np.int64))
        keys = np.array(keys, np.uint64).reshape(-1, 2).view(np.int64)
        longs = [pa.FixedSizeListArray.from_arrays(pa.array(np.concatenate(x) if x else np.zeros(0, np.int64)), k).cast(pa.list_(pa.int64())) for x, k in ((lanes, LANES // CHUNK), (bits, BITS // 64))]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(keys[:, 0]), pa.array(keys[:, 1]), *longs], names=[id_col, "n_shingles", "k1", "k2", "lanes", "bits"])


def sketches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, k1, k2: the set's hash, lanes: the signature, one long a chunk, bits: the companion)."""
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(lambda b: _sketch(b, id_col, text_col), f"`{id_col}` {kind}, n_shingles long, k1 long, k2 long, lanes array<long>, bits array<long>")


def chunk_keys(reps: DataFrame) -> DataFrame:
    """(key, rep, chunk, out): one row for each chunk and each lane ``out`` that is left out of it."""
    places = [(c, out) for c in range(LANES // CHUNK) for out in range(CHUNK)]
    keep = [~(0xFFFF << (16 * i)) & 0xFFFFFFFFFFFFFFFF for i in range(CHUNK)]
    signed = [k - (1 << 64) if k >> 63 else k for k in keep]
    made = F.array(*[F.struct(F.xxhash64(F.lit(CHUNK * c + out), F.col("lanes")[c].bitwiseAND(F.lit(signed[out]))).alias("key"), F.lit(c).alias("chunk"), F.lit(out).alias("out")) for c, out in places])
    return reps.select("rep", F.inline(made))


def first_shared(x: str, y: str):
    """Whether this key is the first that signatures ``x`` and ``y`` share."""
    apart = [F.col(f"{x}.lanes")[c].bitwiseXOR(F.col(f"{y}.lanes")[c]) for c in range(LANES // CHUNK)]

    def agree(d):
        lanes = [F.when(d.bitwiseAND(F.lit(m if m < 1 << 63 else m - (1 << 64))) != 0, 1).otherwise(0) for m in (0xFFFF << (16 * i) for i in range(CHUNK))]
        return sum(lanes[1:], lanes[0]) <= 1

    own = F.element_at(F.array(*apart), F.col(f"{x}.chunk") + 1)
    test = (own != 0) | (F.col(f"{x}.out") == 0)
    for c, d in enumerate(apart[:-1]):
        test = test & ((F.col(f"{x}.chunk") <= c) | ~agree(d))
    return test


def alike(x: str, y: str, share: int):
    """The companions are close enough, and the sets' sizes allow the similarity."""
    bits = [F.bit_count(F.col(f"{x}.bits")[i].bitwiseXOR(F.col(f"{y}.bits")[i])) for i in range(BITS // 64)]
    return (100 * F.least(f"{x}.n", f"{y}.n") >= share * F.greatest(f"{x}.n", f"{y}.n")) & (sum(bits[1:], bits[0]) <= COMPANION)


def _verify(batches, share: int):
    """Rows come hub by hub: the hub's own texts first, then its partners'. Only the hub's sets are held."""
    words, hub, sets = Cache(word_hash), None, []
    for batch in batches:
        ok, col = [], lambda name: batch.column(batch.schema.names.index(name)).to_pylist()  # noqa: B023
        for group, own, text in zip(zip(col("a"), col("salt"), strict=True), col("own"), texts_of(batch, "t"), strict=True):
            s = shingles(text, words)
            if group != hub:
                hub, sets = group, []
            if own:
                sets.append(s)
            both = [] if own else [(len(np.intersect1d(s, t, assume_unique=True)), len(t)) for t in sets]
            ok.append(any(n and 100 * n >= share * (len(s) + m - n) for n, m in both))
        yield pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index(c)).filter(pa.array(ok, pa.bool_())) for c in ("a", "b")], names=["a", "b"])


def confirm(pairs: DataFrame, docs: DataFrame, share: int, id_col: str, text_col: str) -> DataFrame:
    """The written pairs (a, b) whose full sets are similar enough; they are written, too.

    A text is sent once for each ``ROOM`` pairs of the document ``a``, not with each of its pairs, and these pairs are
    told apart by a salt, so that a hub of very many pairs is spread over tasks.
    """
    text = docs.select(F.col(id_col).alias("__i"), F.col(text_col).alias("t")).filter(F.col("__i").isNotNull())
    hubs = pairs.groupBy("a").agg(F.ceil(F.count("*") / ROOM).alias("salts")).filter("salts > 1")
    salt = F.coalesce(F.pmod(F.xxhash64("b"), F.col("salts")), F.lit(0)).alias("salt")
    salted = pairs.join(hubs, "a", "left").select("a", salt, F.lit(False).alias("own"), "b")
    owners = salted.select("a", "salt", F.lit(True).alias("own"), F.col("a").alias("b")).distinct()
    asked = materialize(salted.unionByName(owners), "asked")
    with settings(docs.sparkSession, ASKED_ONLY):
        rows = asked.filter("salt >= 0").join(text, F.col("b") == F.col("__i")).select("a", "salt", "own", "b", "t")  # the filter is what Spark asks for to make a Bloom filter
        rows = rows.repartition("a", "salt").sortWithinPartitions("a", "salt", F.desc("own"))
        kind = pairs.schema["a"].dataType.simpleString()
        return materialize(rows.mapInArrow(lambda x: _verify(x, share), f"a {kind}, b {kind}"), "links")


def paired(members: DataFrame) -> DataFrame:
    """Pairs of ``members`` (key, m, rep, ...) of one key as columns x and y, each pair once.

    The m members of a key are dealt to blocks of about ``BLOCK``, and each two blocks meet in a join key of their
    own, so a key that very many documents share is spread over tasks.
    """
    blocks = F.ceil(F.col("m") / BLOCK).cast("int")
    dealt = members.withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    x = dealt.withColumn("other", F.explode(F.sequence("block", F.col("blocks") - 1))).alias("x")
    y = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("block")))).alias("y")
    once = (F.col("x.block") < F.col("y.block")) | (F.col("x.rep") < F.col("y.rep"))
    return x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.other") == F.col("y.block")) & (F.col("x.block") == F.col("y.other")) & once)


@tidy
def near_duplicates(docs: DataFrame, share: int = SHARE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id, kept) for each row; links where 100 * intersection >= share * union."""
    kind = docs.schema[id_col].dataType.simpleString()
    sk = materialize(sketches(docs, id_col, text_col), "sketches")
    usable = sk.filter(F.col(id_col).isNotNull() & (F.col("n_shingles") > 0))
    reps = usable.groupBy("k1", "k2").agg(F.min(id_col).alias("rep"), F.min("n_shingles").alias("n"), F.min("lanes").alias("lanes"), F.min("bits").alias("bits"))
    reps = materialize(reps, "reps")
    keys = chunk_keys(reps)
    groups = keys.groupBy("key").agg(F.min("rep").alias("first"), F.count("*").alias("m")).filter("m > 1").drop("m")
    shared = materialize(keys.join(groups, "key"), "keys")  # only keys with two members or more
    wanted = shared.filter("rep <> first").select(F.col("first").alias("a"), F.col("rep").alias("b")).distinct()
    info = reps.select("rep", "n", "bits")
    stars = wanted.join(info.alias("x"), F.col("a") == F.col("x.rep")).join(info.alias("y"), F.col("b") == F.col("y.rep")).filter(alike("x", "y", share)).select("a", "b")
    stars = materialize(stars, "stars")
    links = confirm(stars, docs, share, id_col, text_col)
    comp = materialize(connected_components(links), "components")
    tagged = shared.join(comp, shared["rep"] == comp["id"], "left").select("key", "chunk", "out", "rep", "first", F.coalesce("component", "rep").alias("c"))
    mixed = tagged.groupBy("key").agg(F.min("c").alias("low"), F.max("c").alias("high"), F.count("*").alias("m")).filter("low <> high").select("key", "m")
    tagged = materialize(tagged.join(mixed, "key").join(reps.drop("k1", "k2"), "rep"), "mixed")
    rest = paired(tagged).filter((F.col("x.c") != F.col("y.c")) & alike("x", "y", share) & first_shared("x", "y"))
    rest = rest.select(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b"))
    rest = materialize(rest.join(stars, ["a", "b"], "left_anti"), "rest")
    links = links.unionByName(confirm(rest, docs, share, id_col, text_col))
    comp = connected_components(links)
    found = reps.join(comp, reps["rep"] == comp["id"], "left").select("k1", "k2", F.coalesce("component", "rep").alias("__c"))
    same = sk.join(found, ["k1", "k2"], "left").withColumn("component_id", F.when(F.col("n_shingles") > 0, F.when(F.col(id_col).isNotNull(), F.col("__c"))).otherwise(F.col(id_col)))
    return same.select(id_col, "n_shingles", "component_id", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True)).alias("kept"))
