"""Quality rules with thresholds that follow the data.

A document's measures come from its words (runs of non-blank characters) and lines. Two fixed rules
fail a document outright. Beyond them, each group of language and source has its own limits: a
measure fails that lies further beyond the group's quartiles than ``REACH`` times their distance, or
times the measure's least distance in ``MEASURES`` where a group hardly varies.

Quartiles come from mergeable quantile sketches with buckets of equal ratio ``RATIO``: a value is known
by its bucket, within half a percent. Buckets' counts add up, so each task sketches its own rows
first, a hot group costs no more than a cold one, the sketches of a language or of everything are
sums of its groups', and the order of merging shows nowhere: equal inputs give equal limits.

A group's limits are drawn toward those of its language, and these toward those of all documents,
as if ``PRIOR`` more documents had the latter. So small groups lean on large ones without a size at
which they begin to count. Limits come back to the documents by a join on the group.

Defined results: a null or empty text has no words and fails the fixed rule; null languages and
sources form groups of their own; equal rows get equal verdicts; an empty table gives no rows; of
the documents' columns those that are called like a result are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import forget, keep, small, spans_of, text_bytes

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines"]
#: Measures of a document: the least distance of the quartiles that counts, and whether small values fail as well.
MEASURES = {"symbol_share": (0.01, False), "repeat_share": (0.05, False), "dup_line_share": (0.07, False), "word_length": (0.15, True)}
REACH = 4.0
PRIOR = 50
RATIO = 1.01
#: The bucket of values that are (nearly) nothing.
NOTHING = -(1 << 20)
MIN_WORDS = 50
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True
_ODD = np.uint64(0x9E3779B97F4A7C15)


def count(df: DataFrame) -> DataFrame:
    """df without text, with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and n_lines (long)."""
    fields = [f for f in df.schema if f.name != "text"]
    names = [f.name for f in fields]

    def measure(raw: bytes, ids: dict[bytes, int]) -> tuple[int, ...]:
        words = raw.split()
        n = len(words)
        if not n:
            return 0, 0, 0, 0, 0, 0
        data = np.frombuffer(raw, np.uint8)
        chars = int(np.count_nonzero(~_BLANK[data] & ((data & 0xC0) != 0x80)))
        symbols = int(np.count_nonzero(_SYMBOL[data]))
        lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
        repeats = 0
        if n > 3:
            for w in words:
                if w not in ids:
                    ids[w] = xxhash.xxh3_64_intdigest(w)
            h = np.fromiter(map(ids.__getitem__, words), np.uint64, n)
            window = (h[:-2] * _ODD + (h[1:-1] ^ (h[1:-1] >> np.uint64(29)))) * _ODD + (h[2:] ^ (h[2:] >> np.uint64(31)))
            _, place, times = np.unique(window, return_inverse=True, return_counts=True)
            twice = np.flatnonzero(times[place] > 1)
            if len(twice):
                mark = np.zeros(n + 1, np.int32)
                np.add.at(mark, twice, 1)
                np.add.at(mark, twice + 3, -1)
                repeats = int(np.count_nonzero(np.cumsum(mark[:-1])))
        return n, chars, symbols, len(lines) - len(set(lines)), repeats, len(lines)

    def run(batches):
        ids: dict[bytes, int] = {}
        for batch in batches:
            data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
            made = []
            for a, b in spans_of(offsets):
                raw, at = data[offsets[a] : offsets[b]].tobytes(), (offsets[a : b + 1] - offsets[a]).tolist()
                made += [measure(raw[at[i] : at[i + 1]], ids) for i in range(b - a)]
                if len(ids) > 400_000:
                    ids.clear()
            kept = [batch.column(batch.schema.get_field_index(x)) for x in names]
            columns = list(zip(*made, strict=True)) if made else [[]] * len(COUNTS)
            yield pa.RecordBatch.from_arrays([*kept, *(pa.array(x, pa.int64()) for x in columns)], [*names, *COUNTS])

    return df.mapInArrow(run, T.StructType([*fields, *(T.StructField(x, T.LongType()) for x in COUNTS)]))


def share_of() -> dict[str, Column]:
    """Each measure by the counts."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    return {
        "symbol_share": F.col("n_symbols") / F.greatest("word_chars", F.lit(1)),
        "repeat_share": F.col("n_repeat_words") / words,
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "word_length": F.col("word_chars") / words,
    }


def shares(df: DataFrame) -> DataFrame:
    return df.withColumns(share_of())


def sketched(measured: DataFrame, groups: list[str]) -> DataFrame:
    """(groups.., measure, bucket, n): the sketch of each measure in each group."""
    bucket = lambda m: F.when(F.col(m) < 1e-6, NOTHING).otherwise(F.ceil(F.log(F.col(m)) / F.log(F.lit(RATIO)))).cast("int")
    each = F.explode(F.array(*(F.struct(F.lit(m).alias("measure"), bucket(m).alias("bucket")) for m in MEASURES)))
    return measured.select(*groups, each.alias("at")).groupBy(*groups, "at.measure", "at.bucket").agg(F.count(F.lit(1)).alias("n"))


def quartiles(sketch: DataFrame, groups: list[str]) -> DataFrame:
    """(groups.., measure, total, q1, q3) of sketches; those of coarser groups are merged on the way."""
    merged = sketch.groupBy(*groups, "measure", "bucket").agg(F.sum("n").alias("n"))
    of = Window.partitionBy(*groups, "measure")
    upto = F.sum("n").over(of.orderBy("bucket"))
    value = F.when(F.col("bucket") == NOTHING, 0.0).otherwise(2 * F.pow(F.lit(RATIO), F.col("bucket")) / (RATIO + 1))
    rows = merged.select(*groups, "measure", value.alias("value"), upto.alias("upto"), F.sum("n").over(of).alias("total"))
    at = lambda q: F.min(F.when(F.col("upto") >= F.ceil(F.col("total") * q), F.col("value")))
    return rows.groupBy(*groups, "measure").agg(F.max("total").alias("total"), at(0.25).alias("q1"), at(0.75).alias("q3"))


def limits(measured: DataFrame, groups: list[str]) -> DataFrame:
    """(groups.., measure, low, high) of each group, drawn toward its coarser groups (the first of the columns, then all)."""
    sketch = keep(sketched(measured, groups), "quality-sketch")
    least = F.coalesce(*(F.when(F.col("measure") == m, F.lit(x)) for m, (x, _) in MEASURES.items()))
    both = F.coalesce(*(F.when(F.col("measure") == m, F.lit(two)) for m, (_, two) in MEASURES.items()))
    out = None
    for depth in range(len(groups) + 1):
        at = groups[:depth]
        spread = REACH * F.greatest(F.col("q3") - F.col("q1"), least)
        own = quartiles(sketch, at).select(*at, "measure", "total", F.when(both, F.col("q1") - spread).otherwise(float("-inf")).alias("low"), (F.col("q3") + spread).alias("high"))
        if out is None:
            out = own.drop("total")
            continue
        wide = out.withColumnsRenamed({**{g: f"_{g}" for g in at[:-1]}, "measure": "_measure", "low": "_low", "high": "_high"})
        same = F.col("measure") == F.col("_measure")
        for g in at[:-1]:
            same = same & F.col(g).eqNullSafe(F.col(f"_{g}"))
        drawn = lambda side: (F.col("total") * F.col(side) + PRIOR * F.col(f"_{side}")) / (F.col("total") + PRIOR)
        out = own.join(wide, same).select(*at, "measure", F.when(both, drawn("low")).otherwise(float("-inf")).alias("low"), drawn("high").alias("high"))
    out = keep(out, "quality-limits")
    forget(sketch)
    return out


def judge(docs: DataFrame, groups: tuple[str, ...] = ("lang", "source")) -> DataFrame:
    """docs without text, with the counts, base_failed and kept. docs needs text and the groups' columns."""
    groups = list(groups)
    taken = {*COUNTS, "base_failed", "kept"}
    counted = keep(count(docs.drop(*(taken - {"text", *groups}))), "quality-counts")
    names = counted.columns
    bounds = limits(shares(counted.filter("n_words > 0").select(*groups, *COUNTS)), groups)
    pivoted = bounds.groupBy(*groups).agg(*(F.max(F.when(F.col("measure") == m, F.col(side))).alias(f"_{m}_{side}") for m in MEASURES for side in ("low", "high")))
    named = pivoted.withColumnsRenamed({g: f"_of_{g}" for g in groups})
    same = F.lit(True)
    for g in groups:
        same = same & F.col(g).eqNullSafe(F.col(f"_of_{g}"))
    joined = counted.join(small(named, 200), same, "left")
    fine = F.lit(True)
    for m, value in share_of().items():
        fine = fine & F.coalesce(value.between(F.col(f"_{m}_low"), F.col(f"_{m}_high")), F.lit(True))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return joined.select(*names, failed.alias("base_failed"), (~failed & fine).alias("kept"))
