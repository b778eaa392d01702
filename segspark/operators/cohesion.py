"""A reference scorer: lexical cohesion of the sentences left and right of a boundary, as a window sees them.

A sentence's probability to end a segment grows as the terms (its distinct runs of three characters)
of up to ``CONTEXT`` sentences up to it (left block) and after it (right block) differ, and as the
smaller block is large enough for that to tell. Both blocks stop at the window's edges, so a window
that cuts the context off gives another probability. Without a right block it is ``PRIOR``.

A block counts each term once for each of its sentences that holds it, so products of blocks are sums
of the sizes of sentences' common sets. A sentence's set stays in its row: the sets of the next
sentences come by window functions over the document, and their intersections are single
expressions. No term is ever a row, and one exchange by document serves, however long it is. A
sentence is scored once for each clipped context, not for each window.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

CONTEXT = 3
#: Fitted once by logistic regression on the training split of composites (sf0.01); the bias also moves the best cut on the validation split to 0.5.
BIAS, SLOPE, SIZE, PRIOR = -22.56, 15.83, 1.88, 0.1


#: Runs that are cut out of a text at a time.
PACK = 8


def trigrams(text: Column) -> Column:
    """Hashes of the distinct runs of three characters; a shorter text is its own."""
    # Pieces of up to PACK runs each, so that no run is looked for from the text's beginning.
    cut = F.regexp_extract_all(text, F.lit(f"(?s)(?=(.{{3,{PACK + 2}}})).{{1,{PACK}}}"), F.lit(1))
    pieces = F.when(F.length(text) < 3, F.array(text)).otherwise(cut)

    def runs(piece: Column) -> Column:
        return F.array(*(F.when(F.length(piece) >= (i + 3 if i else 0), F.xxhash64(F.substring(piece, i + 1, F.lit(3)))) for i in range(PACK)))

    return F.array_distinct(F.array_compact(F.flatten(F.transform(pieces, runs))))


#: Sentences of a long document that a task takes together, where its documents are cut into stretches.
STRETCH = 4096


def stretched(rows: DataFrame, ahead: int, length: int) -> DataFrame:
    """rows (doc_id, idx, ..) dealt by stretches (part) of `length` sentences, each with copies (whole: false) of the `ahead` sentences after it."""
    part, place = F.floor((F.col("idx") - 1) / length), (F.col("idx") - 1) % length
    at = F.array(F.struct(part.alias("part"), F.lit(True).alias("whole")), F.struct((part - 1).alias("part"), F.lit(False).alias("whole")))
    dealt = rows.select("*", F.explode(F.when((place < ahead) & (part > 0), at).otherwise(F.slice(at, 1, 1))).alias("_at"))
    return dealt.select(*rows.columns, "_at.*").repartition("doc_id", "part")


def products(sents: DataFrame, context: int = CONTEXT, length: int | None = None) -> DataFrame:
    """(doc_id, idx, d0, d1 ..): terms that a sentence has in common with itself, the next one, and so on up to 2 * context - 1.

    length: documents are cut into stretches of as many sentences, so that a long one is no single task's.
    """
    by = Window.partitionBy("doc_id", "part") if length else Window.partitionBy("doc_id")
    by = by.orderBy("idx")
    held = stretched(sents.select("doc_id", "idx", "text"), 2 * context - 1, length) if length else sents
    own = held.select("doc_id", "idx", *(("part", "whole") if length else ()), trigrams(F.lower("text")).alias("own"))
    ahead = own.select("*", *(F.lead("own", k).over(by).alias(f"own{k}") for k in range(1, 2 * context)))
    dots = [F.size("own").alias("d0"), *(F.coalesce(F.when(F.col(f"own{k}").isNotNull(), F.size(F.array_intersect("own", f"own{k}"))), F.lit(0)).alias(f"d{k}") for k in range(1, 2 * context))]
    return (ahead.filter("whole") if length else ahead).select("doc_id", "idx", *dots)


def contexts(sents: DataFrame, context: int = CONTEXT, length: int | None = None) -> DataFrame:
    """(doc_id, idx, l1.., r1.., x11..): squared norms of left and right blocks by length, and their products."""
    by = Window.partitionBy("doc_id").orderBy("idx")
    rows = products(sents, context, length)
    near = {}
    for back in range(1 - context, context + 1):  # dot of sentences idx + back and idx + back + k
        for k in range(min(2 * context, context - back + 1)):
            name = f"_{back + context}_{k}"
            near[back, k] = (name, F.col(f"d{k}") if back == 0 else F.coalesce(F.lead(f"d{k}", back).over(by) if back > 0 else F.lag(f"d{k}", -back).over(by), F.lit(0)))
    wide = rows.select("doc_id", "idx", *(c.alias(n) for n, c in near.values()))

    def block(places: list[int]) -> Column:
        return sum((F.col(near[i, j - i][0]) * (2 if i < j else 1) for i in places for j in places if i <= j), F.lit(0)).cast("long")

    sizes = range(1, context + 1)
    out = [block([*range(1 - n, 1)]).alias(f"l{n}") for n in sizes] + [block([*range(1, n + 1)]).alias(f"r{n}") for n in sizes]
    for a in sizes:
        for b in sizes:
            out.append(sum((F.col(near[i, j - i][0]) for i in range(1 - a, 1) for j in range(1, b + 1)), F.lit(0)).cast("long").alias(f"x{a}{b}"))
    return wide.select("doc_id", "idx", *out)


def _choose(names: list[tuple[Column, str]]) -> Column:
    return F.coalesce(*(F.when(when, F.col(name)) for when, name in names))


def probability(cosine: Column, low: Column) -> Column:
    """low: the lesser of the blocks' squared norms."""
    return 1 / (1 + F.exp(-(BIAS + SLOPE * (1 - cosine) + SIZE * F.log(low + 1.0))))


def blocks(left: Column, right: Column, context: int = CONTEXT) -> tuple[Column, Column]:
    """The cosine of blocks of left and right sentences and the lesser squared norm, from the columns of contexts."""
    sizes = range(1, context + 1)
    a, b = _choose([(left == n, f"l{n}") for n in sizes]), _choose([(right == n, f"r{n}") for n in sizes])
    dot = _choose([((left == n) & (right == m), f"x{n}{m}") for n in sizes for m in sizes])
    return F.when(a * b > 0, dot / F.sqrt((a * b).cast("double"))).otherwise(0.0), F.least(a, b).cast("double")


def score_with(mem: DataFrame, table: DataFrame, context: int = CONTEXT) -> DataFrame:
    """mem (doc_id, win, idx, pos, m, ...) with p, rounded to six digits; table: contexts of the same sentences."""
    left, right = F.least(F.col("pos"), F.lit(context)), F.least(F.col("m") - F.col("pos"), F.lit(context))
    p = F.when(right == 0, F.lit(PRIOR)).otherwise(probability(*blocks(left, right, context)))
    return mem.join(table, ["doc_id", "idx"], "left").select(*(mem.columns), F.round(p, 6).alias("p"))


def score(mem: DataFrame, sents: DataFrame, context: int = CONTEXT) -> DataFrame:
    return score_with(mem, contexts(sents, context), context)
