"""Near-duplicate documents by MinHash with tensored banding.

A document's set holds its distinct shingles of lower-cased words. Two collections of small minhash
groups are computed; a table's key combines one group of the first collection with one of the
second, so ``GROUPS`` squared tables need only twice ``GROUPS`` groups of minhashes (2 * GROUPS *
ROWS values in place of 2 * GROUPS ** 2 * ROWS). At a similarity of 0.8 a pair shares some table
with probability (1 - (1 - 0.8 ** ROWS) ** GROUPS) ** 2, 0.9998 as set here, and more above that.
Documents with equal sets are joined up before, so only different sets meet in tables. Candidates
are confirmed on their full sets.

Defined results: a document without words (or null text) has an empty set and links with nothing;
one with fewer words than a shingle takes has its whole sequence as its only shingle; rows with the
same id count as one document each but share their class; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, as_long, keep, mix64, spans_of, text_bytes
from .components import link

GROUPS, ROWS = 9, 2
SHARE = 80
#: Bits of 128 in which the sketches of a pair at the threshold may differ: 12.8 are expected; this is 4.8 deviations more.
BITS = 29
_STEP = np.uint64(0x9E3779B97F4A7C15)
MEMORY = 400_000
#: Bits of the map that narrows down a scan to wanted ids.
SLOTS = 1 << 23


def shingles(words: list[bytes], ids: dict[bytes, int], size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles."""
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    for w in words:
        if w not in ids:
            ids[w] = xxhash.xxh3_64_intdigest(w)
    h = np.fromiter(map(ids.__getitem__, words), np.uint64, n)
    k = min(size, n)
    out = np.full(n - k + 1, np.uint64(k))
    for i in range(k):
        out = mix64(out * _STEP + h[i : n - k + 1 + i])
    return np.unique(out)


def each_set(batches, size: int):
    """(batch, sets of its rows)."""
    ids: dict[bytes, int] = {}
    for batch in batches:
        data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
        sets = []
        for a, b in spans_of(offsets):
            raw, at = data[offsets[a] : offsets[b]].tobytes().lower(), (offsets[a : b + 1] - offsets[a]).tolist()
            for i in range(b - a):
                if len(ids) > MEMORY:
                    ids.clear()
                sets.append(shingles(raw[at[i] : at[i + 1]].split(), ids, size))
        yield batch, sets


def constants(n: int) -> np.ndarray:
    return mix64(np.arange(1, n + 1, dtype=np.uint64) * _STEP)


def signature(values: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """One minhash for each seed."""
    out = np.full(len(seeds), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(values), 2048):
        out = np.minimum(out, ((values[i : i + 2048, None] ^ seeds) * (seeds | np.uint64(1))).min(0))
    return out


def identity(values: np.ndarray) -> int:
    """A 64-bit hash of a set."""
    return int(as_long(mix64(values).sum(dtype=np.uint64, keepdims=True))[0])


def signed(docs: DataFrame, key: str, size: int) -> DataFrame:
    """(id, n_shingles, set_a, keys, sketch0, sketch1): set_a identifies the set; keys of all tables."""

    def run(batches):
        seeds = constants(2 * GROUPS * ROWS + 128)
        tables = mix64(np.arange(GROUPS * GROUPS, dtype=np.uint64) + np.uint64(77)).reshape(GROUPS, GROUPS)
        odd = np.arange(1, 2 * ROWS, 2, dtype=np.uint64)
        for batch, sets in each_set(batches, size):
            n, a, keys, sketches = [], [], [], []
            for values in sets:
                n.append(len(values))
                if not len(values):
                    a.append(None), keys.append(None), sketches.append((None, None))
                    continue
                a.append(identity(values))
                low = signature(values, seeds)
                groups = mix64(low[: 2 * GROUPS * ROWS].reshape(2 * GROUPS, ROWS) * odd).sum(1, dtype=np.uint64)
                keys.append(as_long(mix64((groups[:GROUPS, None] * _STEP + groups[None, GROUPS:]) ^ tables)).reshape(-1))
                bits = (mix64(low[2 * GROUPS * ROWS :]) & np.uint64(1)).astype(np.uint8)
                sketches.append(np.packbits(bits, bitorder="little").view(np.int64).tolist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.int64()), pa.array(keys, pa.list_(pa.int64())), *(pa.array(x, pa.int64()) for x in (zip(*sketches, strict=True) if sketches else ((), ())))], ["id", "n_shingles", "set_a", "keys", "sketch0", "sketch1"])

    return docs.select(F.col(key).cast("long").alias("id"), "text").mapInArrow(run, "id long, n_shingles long, set_a long, keys array<long>, sketch0 long, sketch1 long")


def sets_of(docs: DataFrame, size: int, wanted: DataFrame) -> DataFrame:
    """(vertex, set): the full sets of docs (id, text) whose id may be in wanted (id); set: sorted hashes.

    The wanted ids reach the tasks as a bitmap of ``SLOTS`` bits; ids that only share a bit come too.
    """
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(SLOTS)) + 1
    rows = wanted.select(slot("id").alias("x")).groupBy(F.bitmap_bucket_number("x").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("x")).alias("bits")).collect()
    bits = np.zeros(SLOTS, bool)
    for r in rows:
        got = np.unpackbits(np.frombuffer(r.bits, np.uint8), bitorder="little")
        bits[(r.part - 1) * len(got) : r.part * len(got)] = got
    shared = docs.sparkSession.sparkContext.broadcast(np.packbits(bits))

    def run(batches):
        bits = np.unpackbits(shared.value).astype(bool)

        def likely():
            for batch in batches:
                yield batch.filter(pa.array(bits[batch.column(1).to_numpy() - 1]))

        for _, sets in each_set(likely(), size):
            sets = [x for x in sets if len(x)]
            yield pa.RecordBatch.from_arrays([pa.array([identity(x) for x in sets], pa.int64()), pa.array([as_long(x) for x in sets], pa.list_(pa.int64()))], ["vertex", "set"])

    return docs.select("id", slot("id").alias("slot"), "text").mapInArrow(run, "vertex long, set array<long>")


def classes(docs: DataFrame, key: str = "doc_id", size: int = 5) -> DataFrame:
    """(key, n_shingles, component_id, kept) for each row of docs."""
    rows = docs.select(F.col(key).cast("long").alias("id"), "text")
    with Scratch() as scratch:
        marked = scratch.keep(signed(docs, key, size), "signed")
        # One vertex, named by the set's hash, stands for all rows with the same set.
        same = marked.filter("n_shingles > 0").groupBy("set_a").agg(F.min("id").alias("rep"), F.min("n_shingles").alias("n"), F.min("sketch0").alias("sketch0"), F.min("sketch1").alias("sketch1"), F.min("keys").alias("keys"))
        same = scratch.keep(same, "sets")
        # Tables on the diagonal come first: no two of them have a group in common.
        order = [i * GROUPS + (i + d) % GROUPS for d in range(GROUPS) for i in range(GROUPS)]

        def buckets(lot: int, lots: int) -> DataFrame:
            keys = [F.col("keys")[i] for t, i in enumerate(order) if t % lots == lot]
            return same.select(F.posexplode(F.array(*keys)).alias("at", "key"), F.col("set_a").alias("id")).select("key", (F.col("at") * lots + lot).alias("t"), "id")

        features = same.select(F.col("set_a").alias("id"), F.col("n").alias("size"), "sketch0", "sketch1")

        def with_sets(pairs: DataFrame) -> DataFrame:
            pairs = scratch.keep(pairs, "pairs")
            ends = scratch.keep(pairs.select(F.explode(F.array("a", "b")).alias("set_a")).distinct(), "ends")
            wanted = ends.join(same, "set_a").select(F.col("rep").alias("id"))
            sets = sets_of(rows, size, wanted).join(ends.withColumnRenamed("set_a", "vertex"), "vertex", "left_semi").dropDuplicates(["vertex"])
            sets = scratch.keep(sets, "full-sets")
            return pairs.join(sets.select(F.col("vertex").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("vertex").alias("b"), F.col("set").alias("y")), "b")

        def fits(a, b):
            differing = F.bit_count(a("sketch0").bitwiseXOR(b("sketch0"))) + F.bit_count(a("sketch1").bitwiseXOR(b("sketch1")))
            return (100 * F.least(a("size"), b("size")) >= SHARE * F.greatest(a("size"), b("size"))) & (differing <= BITS)

        labels = link(buckets, features, fits, with_sets, SHARE)
        scratch.frames.append(labels)
        least = labels.join(same, labels.id == same.set_a).groupBy("label").agg(F.min("rep").alias("component_id"))
        found = labels.join(least, "label").select(F.col("id").alias("set_a"), "component_id")
        reps = same.select("set_a", "rep").join(found, "set_a", "left").select("set_a", F.coalesce("component_id", "rep").alias("component_id"))
        out = marked.select("id", "n_shingles", "set_a").join(reps, "set_a", "left").withColumn("component_id", F.coalesce("component_id", "id"))
        return keep(out.select(F.col("id").alias(key), "n_shingles", "component_id", F.col("component_id").eqNullSafe(F.col("id")).alias("kept")), "classes")
