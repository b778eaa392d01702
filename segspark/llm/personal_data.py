"""Personal data: fixed patterns, and candidates chosen by boosted trees. DataFrame functions only.

Base spans come from fixed patterns. Wider generators then propose spans, overlapping ones too, of
the same kinds: addresses spelt out ("name at host dot org", "name [at] host.org"), other number
forms, numbers without a country code. Each candidate becomes features of its format (lengths,
digits, separators, check sum, grouping) and of its context (telling words and characters around
it); boosted trees, fitted to ``examples`` (labelled rows made by rules from a fixed seed, at most
``EXAMPLES`` of them), give a probability, calibrated on rows apart; a candidate is taken from the
probability on at which ``PRECISION`` of those rows were personal data. The trees run as column
expressions.

Positions count code points; ends are exclusive.

Defined results: a null or empty text has no spans; equal rows get equal spans; no column but
``text`` is read, and one called ``base`` or ``spans`` raises ValueError.
"""

from __future__ import annotations

import random
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .boosting import Trees, least_threshold
from .common import fresh

KINDS = ["email", "ip", "card", "phone"]
EXAMPLES = 4_000
PRECISION = 0.98
AROUND = 24

# The base patterns. Runs that cannot start a match elsewhere are taken whole, so that no text takes more
# than linear time; `\G` lets a match begin right after the one before.
_LOCAL = "A-Za-z0-9._%+-"
BASE = {
    "email": rf"(?=[{_LOCAL}])(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?=[0-9])(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?=[0-9])(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){11,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
# Generators of candidates. Mail addresses have at most 64 characters before the sign and 63 between dots.
WIDE = {
    "email": rf"(?<![{_LOCAL}])[{_LOCAL}]{{2,64}}+ ?(?:\(at\)|\[at\]|\bat\b|@) ?[A-Za-z0-9-]{{2,64}}+(?: ?(?:\(dot\)|\[dot\]|\bdot\b|\.) ?[A-Za-z0-9-]{{2,64}}+){{1,6}}+",
    "ip": r"(?<![0-9A-Fa-f:.])(?:(?:[0-9A-Fa-f]{1,4}:){3,7}+[0-9A-Fa-f]{1,4}|[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?::[0-9]{1,5}+))(?![0-9A-Fa-f:.])",
    "card": r"(?<![0-9])[0-9]{4}(?:[ ./_-]{1,2}[0-9]{4}){3}(?![0-9])",
    "phone": r"(?<![0-9+A-Za-z])(?:00|\()?[0-9]{2,4}\)?[ ./-]{1,2}[0-9]{3,4}[ ./-][0-9]{3,4}(?![0-9A-Za-z])",
}
# What a text must hold for a pattern to be tried at all.
NEEDS = {"email": r"@|\bat\b", "ip": r"[0-9][.:][0-9A-Fa-f]", "card": r"[0-9]", "phone": r"[0-9]"}
# Words that often stand near each kind, and near other numbers.
TELLING = {"email": "mail|contact|write|reach", "ip": "host|server|login|address", "card": "card|visa|credit|paid|payment", "phone": "call|phone|tel|mobile|fax|dial"}
OTHER = "order|invoice|version|page|date|isbn|part|serial|ratio|time|meet|look"


def luhn(digits: Column) -> Column:
    backwards = F.split(F.reverse(digits), "")
    values = F.transform(backwards, lambda c, i: F.when(i % 2 == 1, F.element_at(F.array(*map(F.lit, (0, 2, 4, 6, 8, 1, 3, 5, 7, 9))), c.try_cast("int") + 1)).otherwise(c.try_cast("int")))
    return F.aggregate(values, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0


def found(text: Column, kind: str, pattern: str, guard: str | None) -> Column:
    """Array of (start, stop, kind, what) for the matches of a pattern, leftmost first, without overlap."""
    between, what = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    seen = F.struct(F.lit(0).alias("at"), F.lit([]).cast("array<int>").alias("starts"))
    lengths = F.zip_with(F.slice(between, 1, F.size(what)), what, lambda gap, w: F.struct(F.length(gap).alias("gap"), F.length(w).alias("n")))
    starts = F.aggregate(lengths, seen, lambda a, x: F.struct((a["at"] + x["gap"] + x["n"]).alias("at"), F.concat(a["starts"], F.array(a["at"] + x["gap"])).alias("starts")))["starts"]
    spans = F.zip_with(starts, what, lambda s, w: F.struct(s.alias("start"), (s + F.length(w)).alias("stop"), F.lit(KINDS.index(kind)).alias("kind"), w.alias("what")))
    none = F.lit([]).cast("array<struct<start:int,stop:int,kind:int,what:string>>")
    return spans if guard is None else F.when(guard_of(text, guard), spans).otherwise(none)


def guard_of(text: Column, guard: str) -> Column:
    return F.contains(text, F.lit(guard)) if len(guard) == 1 else F.rlike(text, F.lit(guard))


def digits_of(what: Column) -> Column:
    return F.regexp_replace(what, "[^0-9]", "")


def base(text: Column) -> Column:
    """All spans of the base patterns that pass their checks."""
    valid = {
        "email": lambda s: F.lit(True),
        "ip": lambda s: F.forall(F.split(s["what"], r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.substring(F.ltrim(p, F.lit("0")), 1, 3).try_cast("int"), F.lit(0)) <= 255)),
        "card": lambda s: luhn(digits_of(s["what"])),
        "phone": lambda s: F.length(digits_of(s["what"])).between(9, 15),
    }
    guards = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9][ 0-9-]{10}", "phone": "+"}
    return F.concat(*(F.filter(found(text, k, BASE[k], guards[k]), valid[k]) for k in KINDS))


def candidates(text: Column) -> Column:
    """All spans that the generators propose."""
    return F.concat(*(found(text, k, WIDE[k], NEEDS[k]) for k in KINDS))


FEATURES = ["kind", "length", "n_digits", "n_separators", "n_kinds_of_separator", "n_distinct", "luhn", "grouped", "spelt", "known_end", "small_parts", "telling", "other", "edge_before", "edge_after"]


def features(kind: Column, what: Column, before: Column, after: Column) -> dict[str, Column]:
    digits = digits_of(what)
    separators = F.regexp_replace(what, "[0-9A-Za-z]", "")
    near = F.lower(F.concat(before, F.lit(" "), after))
    telling = F.lit(False)
    for i, k in enumerate(KINDS):
        telling = F.when(kind == i, F.rlike(near, F.lit(TELLING[k]))).otherwise(telling)
    return {
        "kind": kind,
        "length": F.length(what),
        "n_digits": F.length(digits),
        "n_separators": F.length(separators),
        "n_kinds_of_separator": F.size(F.array_distinct(F.split(separators, ""))),
        "n_distinct": F.size(F.array_distinct(F.split(digits, ""))),
        "luhn": luhn(digits).cast("int"),
        "grouped": F.rlike(what, F.lit(r"^\(?[0-9]{3}\)?[ ./-]{1,2}[0-9]{3}[ ./-][0-9]{4}$|^[3-6][0-9]{3}([ ./_-]{1,2}[0-9]{4}){3}$")).cast("int"),
        "spelt": F.rlike(F.lower(what), F.lit(r"[\[(]at[\])]|[\[(]dot[\])]|\bat\b.*\bdot\b")).cast("int"),
        "known_end": F.rlike(F.lower(what), F.lit(r"(\.|dot[\])]? ?)(com|org|net|edu|info|de|fr|es|io)$")).cast("int"),
        "small_parts": F.forall(F.split(F.regexp_replace(what, ":[0-9]+$", ""), r"\."), lambda p: F.coalesce(F.substring(p, 1, 3).try_cast("int"), F.lit(999)) <= 255).cast("int"),
        "telling": telling.cast("int"),
        "other": F.rlike(near, F.lit(OTHER)).cast("int"),
        "edge_before": F.rlike(before, F.lit(r"(^|[\s:(<\"])$")).cast("int"),
        "edge_after": F.rlike(after, F.lit(r"^($|[\s.,;:)>\"])")).cast("int"),
    }


def examples(n: int = EXAMPLES, seed: int = 7) -> list[tuple[int, str, str, str, int]]:
    """(kind, what, before, after, label): made by rules; even ones personal data, odd ones what only looks like it."""
    r = random.Random(seed)
    word = lambda a=3, b=8: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randint(a, b)))
    number = lambda k: "".join(r.choice("0123456789") for _ in range(k))

    def card(good: bool) -> str:
        d = r.choice("3456") + number(14)
        s = sum(sum(divmod(2 * int(c), 10)) if i % 2 == 0 else int(c) for i, c in enumerate(reversed(d)))
        last = (-s) % 10
        d += str(last if good else (last + r.randint(1, 9)) % 10)
        return r.choice([" ", "-", ".", "/"]).join(d[i : i + 4] for i in range(0, 16, 4))

    out = []
    for i in range(n):
        kind, good = (i // 2) % 4, i % 2 == 0
        near = f"{word()} {r.choice(TELLING[KINDS[kind]].split('|') if good and r.random() < 0.7 else OTHER.split('|') if not good and r.random() < 0.7 else [word()])}"
        before, after = f"{near}{r.choice([' ', ': '])}", r.choice([" ", ".", ", "]) + word()
        if kind == 0:
            at, dot = r.choice([("[at]", "[dot]"), ("(at)", "(dot)"), (" at ", " dot "), ("[at]", "."), (" @ ", ".")])
            what = f"{word()}{r.choice(['', '.' + word(), number(2)])}{at}{word()}{dot}{r.choice(['com', 'org', 'net', 'de', 'fr'])}" if good else f"{word(2, 6)} at {word(2, 6)}{r.choice(['.', '. '])}{word(2, 6)}"
        elif kind == 1:
            what = r.choice([":".join(f"{r.randrange(1 << 16):x}" for _ in range(8)), ".".join(str(r.randrange(1, 255)) for _ in range(4)) + f":{r.randint(20, 65000)}"]) if good else r.choice([":".join(number(2) for _ in range(r.randint(4, 6))), ".".join(str(r.randrange(256, 999)) for _ in range(4)) + ":" + number(2)])
        elif kind == 2:
            what = card(good)
        else:
            a, b, c = number(3), number(3), number(4)
            what = r.choice([f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"00{number(2)} {b} {c}"]) if good else r.choice([f"{number(4)}-{number(3)}-{number(3)}", f"{number(2)}/{number(4)}/{number(4)}", f"{number(3)} {number(3)} {number(3)}", f"{number(2)}.{number(3)}.{number(3)}"])
        out.append((kind, what, before[-AROUND:], after[:AROUND], int(good)))
    return out


@lru_cache(maxsize=1)
def _fitted(session_id: str) -> tuple[Trees, list[float]]:
    spark = SparkSession.active()
    rows = spark.createDataFrame(examples(), "kind int, what string, before string, after string, label int").coalesce(1)
    made = features(F.col("kind"), F.col("what"), F.col("before"), F.col("after"))
    got = np.array(rows.select(*(c.cast("double").alias(n) for n, c in made.items()), F.col("label").cast("double")).collect(), float)
    x, y = got[:, :-1], got[:, -1]
    part = np.arange(len(x)) // 8 % 2 == 0
    trees = Trees(FEATURES).fit(x[part], y[part]).calibrate(x[~part], y[~part])
    p = trees.probability(x[~part])
    return trees, [least_threshold(p[x[~part, 0] == k], y[~part][x[~part, 0] == k], PRECISION) for k in range(len(KINDS))]


def model(spark: SparkSession) -> tuple[Trees, list[float]]:
    """The trees and each kind's threshold."""
    return _fitted(spark.sparkContext.applicationId)


def find(docs: DataFrame) -> DataFrame:
    """docs with base and spans: arrays of (start, stop, kind, what) in order of start, kind and stop."""
    docs = docs.drop("base", "spans")
    (proposed,) = fresh(docs, "_proposed")
    trees, least = model(docs.sparkSession)
    text = F.coalesce(F.col("text"), F.lit(""))
    order = lambda spans: F.array_sort(F.transform(spans, lambda s: F.struct(s["start"], s["kind"], s["stop"], s["what"])))

    def chosen(s: Column) -> Column:
        before = F.substring(text, F.greatest(s["start"] - AROUND, F.lit(0)) + 1, F.least(s["start"], F.lit(AROUND)))
        p = trees.column(features(s["kind"], s["what"], before, F.substring(text, s["stop"] + 1, F.lit(AROUND))))
        limit = F.element_at(F.array(*(F.lit(x) for x in least)), s["kind"] + 1)
        return p >= limit

    out = docs.withColumn("base", order(base(text))).withColumn(proposed, candidates(text))
    more = F.when(F.size(proposed) == 0, F.col(proposed)).otherwise(F.filter(proposed, chosen))
    return out.withColumn("spans", F.array_distinct(order(F.concat("base", F.transform(more, lambda s: F.struct(s["start"], s["kind"], s["stop"], s["what"])))))).drop(proposed)


def listed(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["stop"].cast("string"))), ",")


def redact(docs: DataFrame) -> DataFrame:
    """docs with every span of text replaced by its kind in angle brackets; overlapping spans by the first one's."""
    names = F.array(*map(F.lit, KINDS))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    held = find(docs)
    text = F.coalesce(F.col("text"), F.lit(""))

    def step(a: Column, s: Column) -> Column:
        later = s["start"] >= a["at"]
        shown = F.concat(a["out"], F.substring(text, a["at"] + 1, s["start"] - a["at"]), F.lit("<"), F.element_at(names, s["kind"] + 1), F.lit(">"))
        return F.struct(F.greatest(a["at"], s["stop"]).alias("at"), F.when(later, shown).otherwise(a["out"]).alias("out"))

    done = F.aggregate("spans", start, step)
    clean = F.concat(done["out"], F.substring(text, done["at"] + 1, F.length(text)))
    return held.withColumn("text", F.when(F.size("spans") == 0, F.col("text")).otherwise(clean)).drop("base", "spans")
