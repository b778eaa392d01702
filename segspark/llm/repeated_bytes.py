"""Removal of byte strings that occur more than once, by a depth-limited radix sort of suffixes.

Only the first ``DEPTH`` bytes of a suffix matter: two suffixes that agree so far are a repeated
window. The sort runs in most-significant-digit passes, each an exchange that only groups of two or
more survive, and after the last pass the groups are exactly the repeated windows:

1. A window's first digit is its anchor: of the grams (``GRAM`` bytes) inside it, the one with the
   least fingerprint, leftmost first. Equal windows have equal anchors at equal offsets. Consecutive
   windows with the same anchor travel as one row (a block), some sixty windows at a time.
2. The second digit is all bytes of the block. Blocks that agree repeat as a whole.
3. Where different blocks share an anchor, their windows are told apart by offset and the first
   half of their bytes, then by the second half: beside each other in a task, about ``FEW`` blocks
   of an anchor at a time, and by an exchange of what is different in those parts.

Digits are 64-bit fingerprints of the bytes (block and windows: two of them). Which fingerprints
survive a pass reaches the next scan of the texts as a bitmap of fixed size; a full bitmap costs
time, not results. No pass gathers a group in one task: all are aggregations and joins.

Defined results: null is an empty text, of which nothing goes; texts shorter than a window stay
whole; equal rows are each other's copies; an empty table gives no rows.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_long, forget, keep, mix64, text_bytes

DEPTH, GRAM = 200, 40
PIECE = 2 << 20
PLACE_BITS = 26
SLOTS = 1 << 25
#: Different blocks of an anchor that are compared in a task; the windows of more are exchanged.
FEW = 64
#: Two odd bases of the rolling fingerprints.
BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)


@lru_cache(maxsize=4)
def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    back = pow(base, -1, 1 << 64)
    out = []
    for b in (base, back):
        p = np.full(n, b, np.uint64)
        p[0] = 1
        out.append(np.cumprod(p))
    return tuple(out)


@lru_cache(maxsize=4)
def letters(base: int) -> np.ndarray:
    return mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(base))


class Prints:
    """Fingerprints of any slices of one buffer."""

    def __init__(self, data: np.ndarray, base: int):
        n = len(data) + 1
        up, self.down = powers(base, 1 << max(n - 1, PIECE + DEPTH).bit_length())
        self.sums = np.zeros(n, np.uint64)
        np.cumsum(letters(base)[data] * up[: n - 1], out=self.sums[1:])

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mix64((self.sums[stop] - self.sums[start]) * self.down[start])

    def grams(self, size: int) -> np.ndarray:
        return mix64((self.sums[size:] - self.sums[:-size]) * self.down[: len(self.sums) - size])


def sliding_least(values: np.ndarray, width: int) -> np.ndarray:
    """The least of each `width` consecutive values."""
    n = len(values) - width + 1
    padded = np.full(-(-len(values) // width) * width, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(values)] = values
    rows = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(rows, 1).reshape(-1)
    behind = np.minimum.accumulate(rows[:, ::-1], 1)[:, ::-1].reshape(-1)
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


def pieces(data: np.ndarray, offsets: np.ndarray):
    """(bytes, where each text begins in them, their lengths, rows, bytes of the row before): whole short texts, or parts of a long one that overlap by a window less one."""
    n, start = len(offsets) - 1, 0
    while start < n:
        stop = int(np.searchsorted(offsets, offsets[start] + PIECE, side="right")) - 1
        if stop > start:
            at = offsets[start : stop + 1]
            yield data[at[0] : at[-1]], at[:-1] - at[0], np.diff(at), np.arange(start, stop), np.zeros(stop - start, np.int64)
            start = stop
            continue
        a, b = int(offsets[start]), int(offsets[start + 1])
        for p in range(0, max(b - a - DEPTH + 1, 1), PIECE):
            part = data[a + p : min(b, a + p + PIECE + DEPTH - 1)]
            yield part, np.zeros(1, np.int64), np.array([len(part)]), np.array([start]), np.array([p])
        start += 1


class Blocks:
    """The blocks of one piece: row, start in the row, number of windows, anchor (offset and digit)."""

    def __init__(self, data, begins, lengths, rows, ahead):
        counts = np.maximum(lengths - DEPTH + 1, 0)
        total = int(counts.sum())
        self.one = None
        if not total:
            self.row = self.start = self.n = self.lead = self.begin = np.zeros(0, np.int64)
            self.gram = np.zeros(0, np.uint64)
            return
        self.one, self.data = Prints(data, BASES[0]), data
        grams = self.one.grams(GRAM)
        place = np.uint64((1 << PLACE_BITS) - 1)
        least = sliding_least((grams & ~place) | np.arange(len(grams), dtype=np.uint64), DEPTH - GRAM + 1) & place
        which = np.repeat(np.arange(len(rows)), counts)
        at = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + begins[which]
        anchor = least[at].astype(np.int64)
        first = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
        self.begin, self.n = at[first], np.diff(np.r_[first, total])
        self.lead, self.gram = anchor[first] - self.begin, grams[anchor[first]]
        self.row = rows[which[first]]
        self.start = self.begin - begins[which[first]] + ahead[which[first]]

    def digits(self, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two fingerprints of all bytes of the chosen blocks, with the anchor's offset."""
        a, b = self.begin[chosen], self.begin[chosen] + self.n[chosen] + DEPTH - 1
        salt = mix64(self.lead[chosen].astype(np.uint64) << np.uint64(32) | self.n[chosen].astype(np.uint64))
        return mix64(self.one.of(a, b) ^ salt), mix64(Prints(self.data, BASES[1]).of(a, b) + salt)


def each_piece(batches):
    for batch in batches:
        data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
        for piece in pieces(data, offsets):
            blocks = Blocks(*piece)
            if len(blocks.row):
                yield batch, blocks


def bitmap(values: DataFrame, column: str) -> np.ndarray:
    """One bit for each of SLOTS values of the column's low bits (packed)."""
    x = F.col(column).bitwiseAND(F.lit(SLOTS - 1)) + 1
    rows = values.select(x.alias("x")).groupBy(F.bitmap_bucket_number("x").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("x")).alias("bits")).collect()
    out = np.zeros(SLOTS // 8, np.uint8)
    for r in rows:
        got = np.frombuffer(r.bits, np.uint8)
        out[(r.part - 1) * len(got) : r.part * len(got)] = got
    return out


def has(bits: np.ndarray, values: np.ndarray) -> np.ndarray:
    at = (values & np.uint64(SLOTS - 1)).astype(np.int64)
    return (bits[at >> 3] >> (at & 7).astype(np.uint8)) & 1 > 0


def repeated(docs: DataFrame) -> DataFrame:
    """(id, mark, start, stop): byte ranges of docs (id, mark, text) that repeated windows cover; ranges may overlap."""
    spark = docs.sparkSession

    def anchors(batches):
        for _, blocks in each_piece(batches):
            gram, n = np.unique(blocks.gram, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(as_long(gram)), pa.array(n.astype(np.int64))], ["gram", "n"])

    twice = docs.select("text").mapInArrow(anchors, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).filter("n > 1").select("gram")
    first = spark.sparkContext.broadcast(bitmap(twice, "gram"))

    def candidates(batches):
        for batch, blocks in each_piece(batches):
            chosen = np.flatnonzero(has(first.value, blocks.gram))
            one, two = blocks.digits(chosen)
            rows = pa.array(blocks.row[chosen])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(as_long(blocks.gram[chosen])), pa.array(as_long(one)), pa.array(as_long(two)), pa.array(blocks.start[chosen]), pa.array(blocks.n[chosen].astype(np.int32)), pa.array(blocks.lead[chosen].astype(np.int32))], ["id", "mark", "gram", "one", "two", "start", "n", "lead"])

    found = keep(docs.select("id", "mark", "text").mapInArrow(candidates, "id long, mark long, gram long, one long, two long, start long, n int, lead int"), "blocks")
    kinds = keep(found.groupBy("gram", "one", "two").agg(F.count(F.lit(1)).alias("times")), "block-kinds")
    whole = found.join(kinds.filter("times > 1").select("one", "two"), ["one", "two"], "left_semi")
    # Anchors with different blocks, one of them single at least: these blocks go on with their bytes.
    mixed = kinds.groupBy("gram").agg(F.count(F.lit(1)).alias("kinds"), F.min("times").alias("least")).filter("kinds > 1 and least = 1").select("gram", "kinds")
    open_ = keep(kinds.join(mixed, "gram"), "open-kinds")
    second = spark.sparkContext.broadcast(bitmap(open_, "one"))

    def bodies(batches):
        for _, blocks in each_piece(batches):
            chosen = np.flatnonzero(has(first.value, blocks.gram))
            one, two = blocks.digits(chosen)
            likely = has(second.value, one)
            chosen, one, two = chosen[likely], one[likely], two[likely]
            _, once = np.unique(one, return_index=True)
            chosen, one, two = chosen[once], one[once], two[once]
            raw = [blocks.data[a : a + n + DEPTH - 1].tobytes() for a, n in zip(blocks.begin[chosen].tolist(), blocks.n[chosen].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(as_long(blocks.gram[chosen])), pa.array(as_long(one)), pa.array(as_long(two)), pa.array(blocks.lead[chosen].astype(np.int32)), pa.array(raw, pa.binary())], ["gram", "one", "two", "lead", "body"])

    cut = docs.select("text").mapInArrow(bodies, "gram long, one long, two long, lead int, body binary")
    cut = cut.groupBy("gram", "one", "two").agg(F.first("lead").alias("lead"), F.first("body").alias("body"))
    cut = keep(cut.join(open_, ["gram", "one", "two"]), "open-blocks")
    # An anchor's blocks are compared in a task, about FEW at a time; of more, the parts' different windows meet by exchange.
    part = F.pmod(F.xxhash64("one"), F.ceil(F.col("kinds") / FEW))
    dealt = cut.withColumn("part", F.xxhash64("gram", part)).select("part", "gram", "one", "two", "lead", "body", "times", "kinds")
    near = dealt.repartition("part").sortWithinPartitions("part", "gram").mapInArrow(lambda x: grouped(x, runs), RUNS)
    large = dealt.filter(F.col("kinds") > FEW).repartition("part").sortWithinPartitions("part", "gram")
    many = keep(large.mapInArrow(lambda x: grouped(x, different), WINDOWS), "open-windows")
    equal = many.groupBy("key", "tail").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").drop("c")
    hits = many.filter("single").join(equal, ["key", "tail"], "left_semi").select("one", "two", F.col("step").alias("low"), F.col("step").alias("high"))
    parts = found.join(near.union(hits), ["one", "two"]).select("id", "mark", (F.col("start") + F.col("low")).alias("start"), (F.col("start") + F.col("high") + DEPTH).alias("stop"))
    ranges = whole.select("id", "mark", "start", (F.col("start") + F.col("n") + DEPTH - 1).alias("stop")).union(parts)
    ranges = keep(ranges, "ranges")
    forget(found, kinds, open_, cut, many)
    return ranges


RUNS = "one long, two long, low int, high int"


def windows_of(bodies: pa.Array, gram: np.ndarray, lead: np.ndarray):
    """(block, step, first digit, second digit) of every window of the blocks with these bytes."""
    data, offsets = text_bytes(bodies)
    prints = Prints(data, BASES[0])
    n = np.diff(offsets) - DEPTH + 1
    block = np.repeat(np.arange(len(n)), n)
    step = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
    at = offsets[:-1][block] + step
    place = mix64(gram[block] + (lead[block] - step).astype(np.uint64))
    return block, step, mix64(prints.of(at, at + DEPTH // 2) ^ place), prints.of(at + DEPTH // 2, at + DEPTH)


def grouped(batches, work):
    """work over whole parts of rows that come in order of part; parts are small."""
    held = None
    for batch in batches:
        table = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
        part = table.column(0).to_numpy()
        last = int(np.searchsorted(part, part[-1])) if len(part) else 0
        held = table.slice(last)
        if last:
            yield work(table.slice(0, last))
    if held is not None and held.num_rows:
        yield work(held)


def _sorted_windows(table: pa.Table):
    """Windows of all blocks in order of part and digits, and which ones equal the one before."""
    part, gram, lead = (table.column(i).to_numpy() for i in (0, 1, 4))
    block, step, key, tail = windows_of(table.column(5), gram.view(np.uint64), lead.astype(np.int64))
    mixed = mix64(key ^ part.view(np.uint64)[block])
    order = np.lexsort((tail, mixed))
    same = (mixed[order][1:] == mixed[order][:-1]) & (tail[order][1:] == tail[order][:-1])
    hit = np.zeros(len(key), bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    return block, step, key, tail, hit, order[np.r_[True, ~same]] if len(order) else order


def runs(table: pa.Table) -> pa.RecordBatch:
    """Runs of windows of single blocks that another block of the part has too."""
    one, two, times = (table.column(i).to_numpy() for i in (2, 3, 6))
    block, step, _, _, hit, _ = _sorted_windows(table)
    at = np.flatnonzero(hit & (times[block] == 1))
    first = np.flatnonzero(np.r_[True, (np.diff(at) > 1) | (np.diff(block[at]) > 0)]) if len(at) else np.zeros(0, np.int64)
    stop = np.r_[first[1:], len(at)] - 1 if len(at) else first
    b = block[at[first]]
    return pa.RecordBatch.from_arrays([pa.array(one[b]), pa.array(two[b]), pa.array(step[at[first]].astype(np.int32)), pa.array(step[at[stop]].astype(np.int32))], ["one", "two", "low", "high"])


WINDOWS = "key long, tail long, one long, two long, step int, single boolean"


def different(table: pa.Table) -> pa.RecordBatch:
    """Each different window of the part once; single where it stands in one single block only."""
    one, two, times = (table.column(i).to_numpy() for i in (2, 3, 6))
    block, step, key, tail, hit, once = _sorted_windows(table)
    b = block[once]
    return pa.RecordBatch.from_arrays([pa.array(as_long(key[once])), pa.array(as_long(tail[once])), pa.array(one[b]), pa.array(two[b]), pa.array(step[once].astype(np.int32)), pa.array(~hit[once] & (times[b] == 1))], ["key", "tail", "one", "two", "step", "single"])


def strip(docs: DataFrame, key: str = "doc_id") -> DataFrame:
    """(key, n_bytes, n_removed, n_spans, kept) for each row of docs; kept: the remaining bytes (binary)."""
    rows = docs.select(F.col(key).alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.select(F.coalesce("id", F.lit(-(2**63))).cast("long").alias("id"), F.xxhash64("text").alias("mark"), "text", F.col("id").alias("shown"))
    ranges = repeated(rows)
    gone = ranges.groupBy("id", "mark").agg(F.collect_set(F.struct("start", "stop")).alias("gone"))

    def cut(batches):
        for batch in batches:
            data, offsets = text_bytes(batch.column(1))
            n, removed, spans, kept = [], [], [], []
            for i, gone in enumerate(batch.column(2).to_pylist()):
                raw = data[offsets[i] : offsets[i + 1]]
                n.append(len(raw))
                if not gone:
                    removed.append(0), spans.append(0), kept.append(raw.tobytes())
                    continue
                edge = np.zeros(len(raw) + 1, np.int32)
                np.add.at(edge, [x["start"] for x in gone], 1)
                np.add.at(edge, [x["stop"] for x in gone], -1)
                covered = np.cumsum(edge[:-1]) > 0
                removed.append(int(covered.sum()))
                spans.append(int((np.diff(np.r_[0, covered.view(np.int8)]) == 1).sum()))
                kept.append(raw[~covered].tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], [key, "n_bytes", "n_removed", "n_spans", "kept"])

    joined = rows.join(gone, ["id", "mark"], "left").select("shown", "text", "gone")
    return joined.mapInArrow(cut, f"`{key}` {docs.schema[key].dataType.simpleString()}, n_bytes long, n_removed long, n_spans long, kept binary")


def digest(kept: DataFrame) -> DataFrame:
    return kept.withColumn("kept_sha256", F.sha2("kept", 256)).drop("kept")
