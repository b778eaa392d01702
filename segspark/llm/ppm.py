"""Language-model scoring by prediction by partial matching over bytes.

The model is a trie of byte contexts up to a fixed depth. Symbols are the bytes of a text and one
end symbol (0xFF, which UTF-8 never uses); contexts that reach before a text are filled with 0xFE.
A text's code length adds, for each symbol, the log probability found by starting at the longest
known context and escaping to shorter ones. Symbols seen in a longer context are excluded from the
shorter ones, so the probabilities of each context add up to one.

``train`` gathers the trie from every row of a DataFrame: each task counts the distinct grams of its
own rows, Spark adds the counts up, and nothing counted is dropped. The most frequent contexts, at
most ``max_nodes`` (context, symbol) pairs, are the trie that is broadcast; all others stay in a table,
``rest``. What is shorter than a frequent context is frequent too, so a symbol whose full context is
broadcast is scored in place. ``score`` sends all other symbols to the part of ``rest`` that ends in the
same ``SHARED`` bytes, where their probability under the whole model is found.

Defined results: a null or empty text is the end symbol alone; an empty training table gives a
uniform model (1/256 for each symbol); equal rows get equal scores; other columns pass through, but for one called
like the result, which is replaced.
"""

from __future__ import annotations

import math
from collections import defaultdict
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import fresh, keep, spans_of, text_bytes

END, PAD = 0xFF, 0xFE
DEPTH = 5
MAX_NODES = 3_000_000
#: Rare contexts are dealt by their last bytes, this many; shorter ones (bounded by the alphabet) go to all parts.
SHARED = 3
#: Bytes of text whose grams are handled at a time; a symbol takes some 60 bytes meanwhile.
SPAN = 1 << 20
#: Symbols and rare pairs that one part is meant to hold.
PART_ROWS = 2_000_000
#: What the parts find is added up in units of 2 ** -36, so that no order of addition shows.
UNIT = float(1 << 36)


def grams(data: np.ndarray, offsets: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """One packed gram (depth context bytes, symbol last) per symbol of each text; where each text's begin."""
    n = len(offsets) - 1
    lengths = np.diff(offsets)
    starts = np.zeros(n + 1, np.int64)
    np.cumsum(lengths + depth + 1, out=starts[1:])
    padded = np.full(int(starts[-1]), PAD, np.uint8)
    at = np.arange(len(data), dtype=np.int64) + np.repeat(starts[:-1] + depth - offsets[:-1], lengths)
    padded[at] = data
    padded[starts[1:] - 1] = END
    wide = padded.astype(np.uint64)
    out = wide.copy()
    for back in range(1, depth + 1):
        out[back:] |= wide[:-back] << np.uint64(8 * back)
    mask = np.ones(len(padded), bool)
    for j in range(depth):
        mask[starts[:-1] + j] = False
    ends = np.zeros(n + 1, np.int64)
    np.cumsum(lengths + 1, out=ends[1:])
    return out[mask], ends


def count_grams(depth: int):
    """For mapInArrow: distinct grams of a task's rows with their counts."""

    def merge(parts: list) -> list:
        keys, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        return [(keys[first], np.add.reduceat(counts, first))]

    def run(batches):
        parts, held = [], 0
        for batch in batches:
            data, offsets = text_bytes(batch.column(0))
            for a, b in spans_of(offsets, SPAN):
                key, _ = grams(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], depth)
                key.sort()
                first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
                parts.append((key[first], np.diff(np.r_[first, len(key)])))
                held += len(first)
                if held > 4_000_000 and len(parts) > 1:
                    parts = merge(parts)
                    if len(parts[0][0]) > 2_000_000:
                        yield from send(parts[0])
                        parts = []
                    held = sum(len(x[0]) for x in parts)
        if parts:
            yield from send(merge(parts)[0])

    def send(part):
        for i in range(0, len(part[0]), 500_000):
            yield pa.RecordBatch.from_arrays([pa.array(part[0][i : i + 500_000].astype(np.int64)), pa.array(part[1][i : i + 500_000].astype(np.int64))], ["gram", "n"])

    return run


@dataclass
class Level:
    contexts: np.ndarray  # sorted
    total: np.ndarray
    distinct: np.ndarray
    over: np.ndarray  # what the context's symbols weigh in the next shorter context
    nodes: np.ndarray  # context << 8 | symbol, sorted
    count: np.ndarray


@dataclass
class Trie:
    """Counts by context length; small enough to broadcast (see max_nodes) but for ``rest``, the table of all rarer contexts' counts."""

    depth: int
    escape: str = "D"
    levels: list[Level] = field(default_factory=list)
    rest: DataFrame | None = None

    @staticmethod
    def build(depth: int, keys: list[np.ndarray], counts: list[np.ndarray], escape: str = "D", beside: Trie | None = None) -> Trie:
        """Of these counts; `beside` holds the shorter contexts that are not among them."""
        out = Trie(depth, escape)
        for k in range(depth + 1):
            order = np.argsort(keys[k])
            node, count = keys[k][order].astype(np.uint64), counts[k][order].astype(np.float64)
            context = node >> np.uint64(8)
            first = np.flatnonzero(np.r_[True, context[1:] != context[:-1]]) if len(node) else np.zeros(0, np.int64)
            if len(node):
                total, distinct = np.add.reduceat(count, first), np.diff(np.r_[first, len(node)]).astype(np.float64)
            else:
                total = distinct = np.zeros(0)
            over = np.zeros(len(first))
            if k and len(node):
                short, weighs = node & np.uint64((1 << 8 * k) - 1), np.zeros(len(node))
                for below in (t.levels[k - 1] for t in (out, beside) if t):
                    if len(below.nodes):
                        at = np.minimum(np.searchsorted(below.nodes, short), len(below.nodes) - 1)
                        weighs += np.where(below.nodes[at] == short, below.count[at], 0.0)
                over = np.add.reduceat(weighs, first)
            out.levels.append(Level(context[first], total, distinct, over, node, count))
        return out

    def holds(self, gram: np.ndarray) -> np.ndarray:
        """Which grams' full contexts are in the trie."""
        contexts = self.levels[self.depth].contexts
        if not len(contexts):
            return np.zeros(len(gram), bool)
        context = gram >> np.uint64(8)
        return contexts[np.minimum(np.searchsorted(contexts, context), len(contexts) - 1)] == context

    def log10(self, gram: np.ndarray, beside: Trie | None = None) -> np.ndarray:
        """log10 probability of each gram's symbol after its context; each context is here or in `beside`."""
        out = np.zeros(len(gram))
        live = np.arange(len(gram))
        over, gone = np.zeros(len(gram)), np.zeros(len(gram))
        for k, level in ((k, t.levels[k]) for k in range(self.depth, -1, -1) for t in (self, beside) if t):
            if not len(level.nodes) or not len(live):
                continue
            node = gram[live] & np.uint64((1 << 8 * (k + 1)) - 1)
            context = node >> np.uint64(8)
            at = np.minimum(np.searchsorted(level.contexts, context), len(level.contexts) - 1)
            known = level.contexts[at] == context
            if not known.any():
                continue
            here, node, at = live[known], node[known], at[known]
            total, distinct = level.total[at] - over[here], level.distinct[at] - gone[here]
            spot = np.minimum(np.searchsorted(level.nodes, node), len(level.nodes) - 1)
            found = level.nodes[spot] == node
            whole = np.where(total > 0, total if self.escape == "D" else total + distinct, 1.0)
            with np.errstate(divide="ignore"):
                hit = (level.count[spot] - 0.5 if self.escape == "D" else level.count[spot]) / whole
                miss = np.where(distinct > 0, (distinct / 2 if self.escape == "D" else distinct) / whole, 1.0)
                out[here] += np.log10(np.where(found, hit, miss))
            over[here], gone[here] = level.over[at], level.distinct[at]
            done = np.zeros(len(live), bool)
            done[np.flatnonzero(known)[found]] = True
            live = live[~done]
        if len(live):
            out[live] -= np.log10(256 - gone[live])
        return out

    def score(self, data: np.ndarray, offsets: np.ndarray, rare: list | None = None) -> np.ndarray:
        """log10 probability of each whole text; where `rare` is given, (texts, grams) of unknown full contexts go there unscored."""
        out = np.zeros(len(offsets) - 1)
        for a, b in spans_of(offsets, SPAN):
            gram, ends = grams(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], self.depth)
            distinct, place = np.unique(gram, return_inverse=True)
            if rare is None:
                value = self.log10(distinct)
            else:
                known, value = self.holds(distinct), np.zeros(len(distinct))
                value[known] = self.log10(distinct[known])
                at = np.flatnonzero(~known[place])
                rare.append((np.searchsorted(ends, at, side="right") - 1 + a, gram[at]))
            out[a:b] = np.add.reduceat(value[place], ends[:-1])
        return out


def train(texts: DataFrame, depth: int = DEPTH, max_nodes: int = MAX_NODES, escape: str = "D") -> Trie:
    """The trie of column ``text`` of every row."""
    counted = texts.select("text").mapInArrow(count_grams(depth), "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n"))
    tops = keep(counted, "ppm-grams")
    cut = [F.struct(F.lit(k).alias("k"), F.col("gram").bitwiseAND(F.lit((1 << 8 * (k + 1)) - 1)).alias("node")) for k in range(depth + 1)]
    nodes = tops.select(F.explode(F.array(*cut)).alias("at"), "n").groupBy("at.k", "at.node").agg(F.sum("n").alias("n"))
    nodes = nodes.withColumn("total", F.sum("n").over(Window.partitionBy("k", F.shiftright("node", 8))))
    nodes = keep(nodes, "ppm-nodes")
    # A context weighs no more than its shorter ones, so a single least weight keeps the trie closed.
    weight = F.floor(F.log2("total") * 16).cast("int")
    rows = nodes.groupBy(weight.alias("w")).agg(F.count(F.lit(1)).alias("n")).collect()
    least, held = 0, 0
    for w, n in sorted(((r.w, r.n) for r in rows), reverse=True):
        held += n
        if held > max_nodes:
            least = w + 1
            break
    out = Trie.build(depth, *by_level(nodes.filter(weight >= least).select("k", "node", "n").toArrow(), depth), escape)
    return replace(out, rest=nodes.filter(weight < least).select("k", "node", "n") if least else None)


def by_level(rows: pa.Table, depth: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Nodes and counts of (k, node, n) for each context length."""
    k, node, n = (rows.column(i).to_numpy() for i in range(3))
    return [node[k == i] for i in range(depth + 1)], [n[k == i] for i in range(depth + 1)]


def score(df: DataFrame, model: Trie, out: str = "score") -> DataFrame:
    """df with the log10 probability of each whole text under the given model, rare contexts included."""
    spark: SparkSession = df.sparkSession
    df = df.drop(out)
    rare_name, row_name, more_name = fresh(df, "_rare", "_row", "_more")
    shared = spark.sparkContext.broadcast(replace(model, rest=None))
    whole = model.rest is None
    schema = T.StructType([*df.schema.fields, T.StructField(out, T.DoubleType())])

    def run(batches):
        for batch in batches:
            data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
            rare = None if whole else []
            batch = batch.append_column(out, pa.array(shared.value.score(data, offsets, rare)))
            if not whole:
                text, gram = (np.concatenate(x) for x in zip((np.zeros(0, np.int64), np.zeros(0, np.uint64)), *rare, strict=True))
                begins = np.searchsorted(text, np.arange(len(offsets)))
                batch = batch.append_column(rare_name, pa.ListArray.from_arrays(pa.array(begins, pa.int32()), pa.array(gram.astype(np.int64))))
            yield batch

    if whole:
        return df.mapInArrow(run, schema)
    first = df.mapInArrow(run, T.StructType([*schema.fields, T.StructField(rare_name, T.ArrayType(T.LongType()))]))
    first = keep(first.withColumn(row_name, F.monotonically_increasing_id()), "ppm-rows")
    more = rare_scores(first.select(F.col(row_name).alias("_row"), F.explode(rare_name).alias("gram")), model, shared).toDF(row_name, more_name)
    joined = first.drop(rare_name).join(more, row_name, "left")
    return joined.withColumn(out, F.col(out) + F.coalesce(F.col(more_name) / UNIT, F.lit(0.0))).select(*(f"`{x}`" for x in schema.names))


def rare_scores(asked: DataFrame, model: Trie, shared) -> DataFrame:
    """(_row, _more): log10 probabilities of the grams of (_row, gram), added up by row in units of 1 / UNIT."""
    spark, depth, escape = asked.sparkSession, model.depth, model.escape
    short = by_level(model.rest.filter(F.col("k") < SHARED).toArrow(), depth)
    short = spark.sparkContext.broadcast(short)
    rest = model.rest.filter(F.col("k") >= SHARED)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), (asked.count() + rest.count()) // PART_ROWS + 1)
    part = lambda node: F.pmod(F.xxhash64(F.shiftright(node, 8).bitwiseAND(F.lit((1 << 8 * SHARED) - 1))), F.lit(parts)).alias("part")
    found = T.StructType([T.StructField("_row", T.LongType()), T.StructField("_more", T.LongType())])

    def look_up(grams: pa.Table, counts: pa.Table) -> pa.Table:
        row, gram = (grams.column(i).to_numpy() for i in ("_row", "gram"))
        total = np.zeros(0, np.int64)
        if len(row):
            keys, n = ([np.concatenate(x) for x in zip(one, two, strict=True)] for one, two in zip(short.value, by_level(counts.select(["k", "node", "n"]), depth), strict=True))
            rare = Trie.build(depth, keys, n, escape, shared.value)
            distinct, place = np.unique(gram.astype(np.uint64), return_inverse=True)
            value = np.rint(rare.log10(distinct, shared.value) * UNIT).astype(np.int64)
            order = np.argsort(row, kind="stable")
            row, value = row[order], value[place][order]
            begins = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
            row, total = row[begins], np.add.reduceat(value, begins)
        return pa.table({"_row": pa.array(row, pa.int64()), "_more": pa.array(total, pa.int64())})

    dealt = asked.select(part(F.col("gram")), "_row", "gram").groupBy("part").cogroup(rest.select(part(F.col("node")), "k", "node", "n").groupBy("part"))
    return dealt.applyInArrow(look_up, found).groupBy("_row").agg(F.sum("_more").alias("_more"))


class Adaptive:
    """A trie that learns while it codes: each symbol is coded, then counted. For single documents."""

    def __init__(self, depth: int = DEPTH, escape: str = "D"):
        self.depth, self.escape = depth, escape
        self.seen: dict[bytes, dict[int, int]] = defaultdict(dict)

    def distribution(self, context: bytes) -> dict[int, float]:
        out, left, gone = {}, 1.0, set()
        for k in range(len(context), -1, -1):
            found = {s: n for s, n in self.seen.get(context[len(context) - k :], {}).items() if s not in gone}
            if not found:
                continue
            total = sum(found.values())
            if self.escape == "D":
                out |= {s: left * (n - 0.5) / total for s, n in found.items()}
                left *= len(found) / 2 / total
            else:
                out |= {s: left * n / (total + len(found)) for s, n in found.items()}
                left *= len(found) / (total + len(found))
            gone |= set(found)
        return out | {s: left / (256 - len(gone)) for s in range(256) if s not in gone}

    def learn(self, context: bytes, symbol: int) -> None:
        for k in range(len(context) + 1):
            at = self.seen[context[len(context) - k :]]
            at[symbol] = at.get(symbol, 0) + 1

    def code(self, text: str | None, learn: bool = True) -> float:
        """log10 probability of the text and its end."""
        raw, total = bytes([PAD] * self.depth) + (text or "").encode() + bytes([END]), 0.0
        for i in range(self.depth, len(raw)):
            context = raw[i - self.depth : i]
            total += math.log10(self.distribution(context)[raw[i]])
            if learn:
                self.learn(context, raw[i])
        return total


def score_adaptive(df: DataFrame, depth: int = 3, escape: str = "C", out: str = "score") -> DataFrame:
    """df with each text's own adaptive code length (log10), every text starting from an empty trie."""
    df = df.drop(out)

    def run(batches):
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text")).to_pylist()
            yield batch.append_column(out, pa.array([Adaptive(depth, escape).code(t) for t in texts], pa.float64()))

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField(out, T.DoubleType())]))


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 7 == 2
