"""Benchmark decontamination: item-sized windows, SimHash, exact weighted-shingle similarity.

Texts and items become words (runs of letters and digits, lower-cased). For each item, windows of
its number of words slide over a document. A window's SimHash adds up the signs of its shingles'
hashes, each shingle weighted by its count; prefix sums over the document give any window's sums by
one subtraction.

Candidates come from a multi-index over the items' fingerprints. They are cut into ``PARTS`` parts of
16 bits, and two fingerprints within ``RADIUS`` bits agree within ``NEAR`` = RADIUS // PARTS bits in some
part. Each part has a table from a value to the items whose part differs from it by at most
``STORED`` bits; a window looks up its own value and all values up to ``NEAR - STORED`` bits from it.
So every item within the radius is met, whatever its distance is made of. What is met is confirmed
by the weighted Jaccard similarity of the shingle counts (sum of minima over sum of maxima).

A window that holds no shingle of any item of its length has similarity 0 with all of them and is
not looked up; this loses nothing. ``RADIUS`` is three deviations beyond the bits expected to differ at
the threshold (a pair there is within it with probability 0.998, more similar ones more often).

The benchmark is sent to all tasks if it has at most ``MOST_WORDS`` words; a larger one is taken in
parts of that size, one pass over the documents each.

Defined results: null or empty texts match nothing; an item with fewer words than a shingle takes
has its whole sequence as its only shingle, and an item without words matches nothing; equal items
all match; rows with equal ids are judged each for itself; an empty benchmark marks nothing; a
column ``leaks`` of the documents is replaced, all others pass through.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import mix64, spans_of, text_bytes

SHINGLE = 5
SHARE = 80
BITS, PARTS = 128, 8
RADIUS = 31
NEAR, STORED = RADIUS // PARTS, 1
#: Starts of windows that are handled at a time.
BLOCK = 1 << 15
MOST_WORDS = 4_000_000
_WORD = re.compile(r"[^\W_]+")
_STEP = np.uint64(0x9E3779B97F4A7C15)
_BIT = np.arange(64, dtype=np.uint64)


def masks(bits: int) -> np.ndarray:
    """All 16-bit values with at most so many bits set."""
    every = np.arange(1 << 16, dtype=np.uint16)
    return every[np.bitwise_count(every) <= bits]


class Words(dict):
    """A blank-separated piece of text to the hashes of its words, eight bytes each."""

    MEMORY = 500_000

    def __missing__(self, piece: str) -> bytes:
        if len(self) >= self.MEMORY:
            self.clear()
        self[piece] = out = b"".join(xxhash.xxh3_64_intdigest(w).to_bytes(8, "little") for w in _WORD.findall(piece.lower()))
        return out

    def of(self, text: str | None) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.__getitem__, (text or "").split())), np.uint64)


def shingles(h: np.ndarray, size: int) -> np.ndarray:
    """One hash for each shingle of `size` words, in order."""
    n = len(h) - size + 1
    out = np.full(max(n, 0), np.uint64(size))
    for i in range(size if n > 0 else 0):
        out = mix64(out * _STEP + h[i : i + n])
    return out


def signs(shingle: np.ndarray) -> np.ndarray:
    """+1 or -1 for each bit of each shingle's fingerprint."""
    words = [mix64(shingle ^ np.uint64(i)) for i in range(BITS // 64)]
    bits = np.concatenate([(w[:, None] >> _BIT) & np.uint64(1) for w in words], 1)
    return (bits.astype(np.int32) << 1) - 1


def fingerprint(sums: np.ndarray) -> np.ndarray:
    """The fingerprints (rows of PARTS 16-bit values) of rows of sums."""
    return np.packbits(sums > 0, axis=-1, bitorder="little").view(np.uint16)


class Items:
    """Benchmark items, ready for search."""

    def __init__(self, rows: list[tuple[int, str | None]]):
        words = Words()
        self.key, self.n, self.size, self.count, prints = [], [], [], [], []
        lengths: dict[int, dict[int, set[int]]] = defaultdict(lambda: defaultdict(set))
        for key, text in rows:
            h = words.of(text)
            if not len(h):
                continue
            size = min(SHINGLE, len(h))
            s = shingles(h, size)
            self.key.append(key), self.n.append(len(h)), self.size.append(size), self.count.append(Counter(s.tolist()))
            prints.append(fingerprint(signs(s).sum(0)))
            for x in s.tolist():
                lengths[size][x].add(len(h))
        self.prints = np.array(prints, np.uint16).reshape(-1, PARTS)
        self.n = np.array(self.n, np.int64)
        # The shingles of each size, and the lengths of the items that hold them.
        self.known, self.first, self.lengths = {}, {}, {}
        self.maybe = np.zeros(1 << 20, bool)
        for size, held in lengths.items():
            self.known[size] = known = np.array(sorted(held), np.uint64)
            each = [sorted(held[x]) for x in known.tolist()]
            self.first[size] = np.r_[0, np.cumsum([len(x) for x in each])]
            self.lengths[size] = np.array([n for x in each for n in x], np.int64)
            self.maybe[(known & np.uint64((1 << 20) - 1)).astype(np.int64)] = True
        # The multi-index: for each part, the items near each value, one value after another.
        self.table = []
        for part in range(PARTS):
            value = (self.prints[:, part, None] ^ masks(STORED)).reshape(-1)
            item = np.repeat(np.arange(len(self.key), dtype=np.int32), len(masks(STORED)))
            order = np.argsort(value, kind="stable")
            self.table.append((np.r_[0, np.cumsum(np.bincount(value, minlength=1 << 16))], item[order]))

    def near(self, prints: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(position in prints, item) of all items of n words within the radius."""
        probes, found = masks(NEAR - STORED), []
        for part, (first, item) in enumerate(self.table):
            value = (prints[:, part, None] ^ probes).astype(np.int64)
            times = first[value + 1] - first[value]
            at = np.repeat(np.arange(len(prints)), times.sum(1))
            begin, times = first[value].reshape(-1), times.reshape(-1)
            within = np.arange(len(at)) - np.repeat(np.cumsum(times) - times, times)
            met = item[np.repeat(begin, times) + within]
            fits = self.n[met] == n
            found.append(at[fits] * len(self.key) + met[fits])
        met = np.unique(np.concatenate(found))
        at, item = met // max(len(self.key), 1), met % max(len(self.key), 1)
        close = np.bitwise_count(prints[at] ^ self.prints[item]).sum(1) <= RADIUS
        return at[close], item[close]

    def hits(self, s: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Places of s that hold a shingle of the benchmark, and the shingles' places among all known."""
        places = np.flatnonzero(self.maybe[(s & np.uint64((1 << 20) - 1)).astype(np.int64)])
        known = self.known[size]
        at = np.minimum(np.searchsorted(known, s[places]), len(known) - 1)
        same = known[at] == s[places]
        return places[same], at[same]

    def likely(self, h: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Which of the texts, one after another in h, hold a shingle of the benchmark (or nearly: one may straddle texts)."""
        out = np.zeros(len(ends), bool)
        for size in self.known:
            places, _ = self.hits(shingles(h, size), size)
            out[np.searchsorted(ends, places, side="right")] = True
        return np.flatnonzero(out)

    def starts(self, s: np.ndarray, size: int) -> dict[int, np.ndarray]:
        """By number of words, the starts of the windows that hold a shingle of an item with so many words."""
        places, at = self.hits(s, size)
        first = self.first[size]
        times = first[at + 1] - first[at]
        within = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
        n, places = self.lengths[size][np.repeat(first[at], times) + within], np.repeat(places, times)
        out = {}
        for words in np.unique(n).tolist():
            span = words - size  # a window of so many words holds span + 1 shingles
            last = max(len(s) - 1 - span, 0)
            here = np.minimum(places[n == words], last + span)
            edge = np.zeros(last + 2, np.int64)
            np.add.at(edge, np.maximum(here - span, 0), 1)
            np.add.at(edge, np.minimum(here, last) + 1, -1)
            out[words] = np.flatnonzero(np.cumsum(edge) > 0)
        return out

    def search(self, h: np.ndarray) -> list[tuple[int, int, int, float]]:
        """(item, first word, words, similarity) of the best window for each item found in a text's word hashes."""
        found: dict[int, tuple[int, int, float]] = {}
        for size in self.known:
            s = shingles(h, size)
            for words, starts in (self.starts(s, size) if len(s) else {}).items():
                while len(starts):
                    a = int(starts[0])
                    some = starts[: np.searchsorted(starts, a + BLOCK)]
                    starts = starts[len(some) :]
                    piece = s[a : int(some[-1]) + words - size + 1]
                    sums = np.zeros((len(piece) + 1, BITS), np.int32)
                    np.cumsum(signs(piece), 0, out=sums[1:])
                    stops = np.minimum(some + words - size + 1, len(s))
                    at, item = self.near(fingerprint(sums[stops - a] - sums[some - a]), words)
                    for b, e, i in zip(some[at].tolist(), stops[at].tolist(), item.tolist(), strict=True):
                        mine, other = Counter(s[b:e].tolist()), self.count[i]
                        low = sum(min(x, other[w]) for w, x in mine.items() if w in other)
                        high = e - b + sum(other.values()) - low
                        if 100 * low >= SHARE * high and low / high > found.get(i, (0, 0, 0.0))[2]:
                            found[i] = (b, e - b + size - 1, low / high)
        return [(self.key[i], a, n, share) for i, (a, n, share) in sorted(found.items())]


MATCH = T.ArrayType(T.StructType([T.StructField("item_id", T.LongType()), T.StructField("first_word", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("similarity", T.DoubleType())]))


def parts_of(benchmark: DataFrame, key: str, text: str) -> list[list[tuple[int, str | None]]]:
    """The benchmark's rows, in parts of MOST_WORDS blanks at most (a longer item alone)."""
    out, held = [[]], 0
    for r in benchmark.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")).orderBy("key", "text").toLocalIterator():
        n = (r.text or "").count(" ") + 1
        if held and held + n > MOST_WORDS:
            out.append([])
            held = 0
        out[-1].append((r.key, r.text))
        held += n
    return out


def matches(docs: DataFrame, benchmark: DataFrame, item_key: str = "item_id", item_text: str = "text") -> DataFrame:
    """docs (with column text) and, in ``leaks``, each benchmark item found: its best window and similarity."""
    out, made = docs.drop("leaks"), []
    for i, rows in enumerate(parts_of(benchmark, item_key, item_text)):
        shared = docs.sparkSession.sparkContext.broadcast(Items(rows))

        name = f"_leaks{i}"

        def run(batches, shared=shared, name=name):
            items, words = shared.value, Words()
            for batch in batches:
                column = batch.column(batch.schema.get_field_index("text"))
                _, offsets = text_bytes(column)
                got: list = [[] for _ in range(len(column))]
                for a, b in spans_of(offsets):
                    each = [words.of(t) for t in column[a:b].to_pylist()]
                    for i in items.likely(np.concatenate(each), np.cumsum([len(x) for x in each])).tolist():
                        got[a + i] = [dict(zip(("item_id", "first_word", "n_words", "similarity"), x, strict=True)) for x in items.search(each[i])]
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(got, LEAKS)], [*batch.schema.names, name])

        made.append(name)
        out = out.mapInArrow(run, T.StructType([*out.schema.fields, T.StructField(name, MATCH)]))
    return out.withColumn("leaks", F.concat(*made)).drop(*made)


LEAKS = pa.list_(pa.struct([("item_id", pa.int64()), ("first_word", pa.int64()), ("n_words", pa.int64()), ("similarity", pa.float64())]))
