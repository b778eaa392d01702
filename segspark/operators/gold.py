"""Documents with known boundaries, made from the tables; splits and samples.

Orders and draws follow md5 of the key, so they agree in every engine. Composites are bundled
inside buckets of the md5's first ``digits`` hex digits: nothing is ordered over all documents.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StructField, StructType
from pyspark.sql.window import Window

from ..sources.tables import forget, keep
from .sentences import count_tokens, html_blocks, sentence_array, split_sentences, words


def draw(key: Column, digits: int = 1) -> Column:
    return F.conv(F.substring(F.md5(key.cast("string")), 1, digits), 16, 10).cast("long")


#: Documents that one bucket of composites is meant to hold.
BUCKET = 1 << 16


def digits_for(docs: DataFrame) -> int:
    """Hex digits that keep buckets of composites near BUCKET documents; one up to a million documents."""
    n, digits = docs.count(), 1
    while n > BUCKET * 16**digits:
        digits += 1
    return digits


def compose(docs: DataFrame, mix: str = "roundrobin", per_bundle: int = 8, digits: int | None = None) -> DataFrame:
    """(doc_id, idx, text, n_tok, y, member): bundles of whole documents, y = 1 on each member's last sentence."""
    if mix == "english":
        docs = docs.filter("lang = 'en'")
    digits = digits or digits_for(docs)
    key = F.md5(F.col("doc_id").cast("string"))
    named = docs.withColumn("bucket", draw(F.col("doc_id"), digits)).withColumn("h", key)
    turn = F.row_number().over(Window.partitionBy("bucket", "lang").orderBy("h"))
    orders = {"roundrobin": ["turn", "lang", "h"], "hash": ["h"], "english": ["h"], "source": ["source", "h"], "lang": ["lang", "h"]}
    # Texts travel once, to their bundle; the order is found on keys alone.
    keys = named.select("doc_id", "bucket", "lang", "source", "h").withColumn("turn", turn)
    placed = keys.withColumn("place", F.row_number().over(Window.partitionBy("bucket").orderBy(*orders[mix])) - 1)
    bundle = (F.col("bucket") * (1 << 32) + F.floor(F.col("place") / per_bundle)).cast("long")
    placed = placed.select("doc_id", "place", bundle.alias("bundle")).join(docs.select("doc_id", "text"), "doc_id")
    nested = placed.groupBy("bundle").agg(F.array_sort(F.collect_list(F.struct("place", "doc_id", sentence_array(F.col("text")).alias("s")))).alias("parts"))
    rows = F.transform("parts", lambda x: F.transform(x["s"], lambda t, i: F.struct(t.alias("text"), (i == F.size(x["s"]) - 1).cast("int").alias("y"), x["doc_id"].alias("member"))))
    out = nested.select(F.col("bundle").alias("doc_id"), F.posexplode(F.flatten(rows)).alias("at", "s"))
    return count_tokens(out.select("doc_id", (F.col("at") + 1).alias("idx"), "s.text", "s.y", "s.member"))


def paragraph_gold(docs: DataFrame) -> DataFrame:
    """y = 1 on the last sentence of each line."""
    lines = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "text"))
    sents = split_sentences(lines)
    last = F.col("idx") == F.max("idx").over(Window.partitionBy("doc_id", "line"))
    order = F.row_number().over(Window.partitionBy("doc_id").orderBy("line", "idx"))
    return sents.withColumn("y", last.cast("int")).withColumn("n", order).select("doc_id", F.col("n").alias("idx"), "text", "y")


def turn_gold(conversations: DataFrame) -> DataFrame:
    """A conversation is a document; y = 1 on the last sentence of each turn."""
    sents = split_sentences(conversations.select("conv_id", "turn", "text"))
    last = F.col("idx") == F.max("idx").over(Window.partitionBy("conv_id", "turn"))
    order = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "idx"))
    return sents.withColumn("y", last.cast("int")).withColumn("n", order).select(F.col("conv_id").alias("doc_id"), F.col("n").alias("idx"), "text", "y")


def page_gold(pages: DataFrame) -> DataFrame:
    """y = 1 on the last sentence of each paragraph of a page's article."""
    sents = split_sentences(html_blocks(pages))
    last = F.col("idx") == F.max("idx").over(Window.partitionBy("page_id", "seg"))
    order = F.row_number().over(Window.partitionBy("page_id").orderBy("seg", "idx"))
    return sents.withColumn("y", last.cast("int")).withColumn("n", order).select(F.col("page_id").alias("doc_id"), F.col("n").alias("idx"), "text", "y")


def planted_gold(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, first_char, last_char) of benchmark passages found verbatim."""
    lines = docs.select("doc_id", "text")
    items = benchmark.select("item_id", F.col("text").alias("item"))
    found = lines.join(F.broadcast(items), F.contains("text", F.col("item")))
    at = F.expr("instr(text, item)")
    return found.select("doc_id", "item_id", at.alias("first_char"), (at + F.length("item") - 1).alias("last_char"))


def chapters(docs: DataFrame, n: int = 12) -> DataFrame:
    """Sources src0 .. src(n-1), each joined to one long chapter of all its documents; y = 1 on each document's last sentence."""
    number = F.regexp_extract("source", "([0-9]+)$", 1).cast("long")
    picked = docs.withColumn("chapter", number).filter(F.col("chapter") < n)
    sents = split_sentences(picked.select("chapter", F.col("doc_id").alias("place"), "text"))
    last = F.col("idx") == F.max("idx").over(Window.partitionBy("chapter", "place"))
    order = F.row_number().over(Window.partitionBy("chapter").orderBy("place", "idx"))
    out = sents.withColumn("y", last.cast("int")).withColumn("n", order)
    return count_tokens(out.select(F.col("chapter").alias("doc_id"), F.col("n").alias("idx"), "text", "y"))


def split_of(key: Column) -> Column:
    """train, val or test (60 / 20 / 20) by md5 of the key."""
    x = F.conv(F.substring(F.md5(key.cast("string")), 5, 4), 16, 10).cast("long") % 100
    return F.when(x < 60, "train").when(x < 80, "val").otherwise("test")


def sample_docs(df: DataFrame, n: int, key: str = "doc_id") -> DataFrame:
    """The n rows of least md5."""
    return df.orderBy(F.md5(F.col(key).cast("string")), key).limit(n)


def exact_copies(docs: DataFrame) -> DataFrame:
    """(text_md5, copies, first_doc) of texts that occur more than once."""
    return docs.groupBy(F.md5("text").alias("text_md5")).agg(F.count(F.lit(1)).alias("copies"), F.min("doc_id").alias("first_doc")).filter("copies > 1")


#: Words of which it is known how many documents have them, most frequent first; others count as rare.
KNOWN_WORDS = 200_000
#: Words ranked at a time in a Python worker. No set of words is empty, so its rows' numbers have 17 bits.
RANKED = 1 << 17


#: Rows of keys up to which a kept table of them is broadcast.
FEW = 1 << 20
#: Words of more than so many times eight bytes are hashed by a digest.
LONG = 8
#: Bytes of texts whose words are told at a time in a Python worker.
TEXTS = 2 << 20


def mix64(x: np.ndarray) -> np.ndarray:
    """The finalizer of splitmix64 on unsigned 64-bit integers."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def few(keys: DataFrame) -> DataFrame:
    """keys, marked for broadcast if they are few; they must be cheap to read twice."""
    return F.broadcast(keys) if keys.count() <= FEW else keys


def spans(sizes: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Ranges of rows with sizes of up to most together; a larger row is a range of its own."""
    ends, start = np.cumsum(sizes, dtype=np.int64), 0
    while start < len(ends):
        stop = int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most, side="right"))
        yield start, (stop := max(start + 1, stop))
        start = stop


def hashed(names: pa.Array) -> np.ndarray:
    """64-bit hashes of different words: eight bytes after the other, those of long words by a digest."""
    length = pc.binary_length(names).to_numpy(zero_copy_only=False).astype(np.int64)
    raw = np.frombuffer(pc.binary_join(pa.array([names.cast(pa.binary())], pa.list_(pa.binary())), b"")[0].as_buffer(), np.uint8)
    blocks = (length + 7) // 8
    at, start = np.cumsum(blocks) - blocks, np.cumsum(length) - length
    padded = np.zeros(int(blocks.sum()) * 8, np.uint8)
    padded[np.arange(len(raw)) + np.repeat(at * 8 - start, length)] = raw
    padded, out = padded.view(np.uint64), mix64(length.astype(np.uint64) + np.uint64(1))
    short = np.flatnonzero(blocks <= LONG)
    for i in range(LONG):
        short = short[blocks[short] > i]
        out[short] = mix64(out[short] ^ padded[at[short] + i])
    for i in np.flatnonzero(blocks > LONG):
        out[i] = int.from_bytes(blake2b(names[int(i)].as_py().encode(), digest_size=8).digest(), "little")
    return out.view(np.int64)


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Of each text the hashes of its different words (see words), in ascending order, one text after the other; and how many of each."""
    parts = pc.split_pattern(texts, " ")
    told = parts.flatten().dictionary_encode()
    held, rank = np.unique(hashed(told.dictionary), return_inverse=True)
    row = np.repeat(np.arange(len(texts)), np.diff(parts.offsets.to_numpy()))
    code = told.indices.to_numpy()
    real = (pc.binary_length(told.dictionary).to_numpy(zero_copy_only=False) > 0)[code]
    row, code = row[real], code[real]
    key = np.sort(row * max(1, len(held)) + rank[code])
    key = key[np.diff(key, prepend=-1) != 0]
    row, place = np.divmod(key, max(1, len(held)))
    return held[place], np.bincount(row, minlength=len(texts))


def bags_of(docs: DataFrame) -> DataFrame:
    """(doc_id, words) of texts that have words: their different words as ascending hashes."""

    def run(batches):
        for batch in batches:
            for start, stop in spans(pc.binary_length(batch.column(1)).to_numpy(), TEXTS):
                found, size = word_hashes(batch.column(1).slice(start, stop - start))
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]).astype(np.int32)), pa.array(found, pa.int64()))
                made = pa.RecordBatch.from_arrays([batch.column(0).slice(start, stop - start), lists], ["doc_id", "words"])
                yield made.filter(pa.array(size > 0))

    texts = docs.filter("text is not null").select("doc_id", F.lower("text").alias("text"))
    return texts.mapInArrow(run, StructType([texts.schema["doc_id"], StructField("words", ArrayType(LongType(), False))]))


def word_sets(docs: DataFrame) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """Documents (doc_id, set), kept; the different sets of words (set, size, words), words as hashes; and what was kept for the latter.

    Texts without words are left out.
    """
    bags = bags_of(docs).select(F.monotonically_increasing_id().alias("at"), "doc_id", F.xxhash64("words").alias("set"), F.size("words").alias("size"), "words")
    # Hashes hardly repeat, so dictionaries of them would be built in vain.
    bags = keep(bags, "word-bags", {"parquet.enable.dictionary": "false"})
    first = keep(bags.groupBy("set").agg(F.min("at").alias("at")).select("at"), "word-firsts")
    of = keep(bags.select("doc_id", "set").distinct(), "word-sets-of")
    return of, bags.join(few(first), "at", "left_semi").select("set", "size", "words"), [bags, first]


#: Lots of pairs at the most.
LOTS = 32


def rarest(sets: DataFrame, share: float) -> DataFrame:
    """(word, set, size, at): as many of each set's words, rarest first, that two sets with a Jaccard similarity of share meet in one.

    Any order of words that all sets follow loses no pair; with rare ones first, few unlike sets meet.
    """
    counts = sets.select(F.explode("words").alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n")).filter("n > 2")
    known = counts.orderBy(F.desc("n"), "word").limit(KNOWN_WORDS).toArrow()
    word = known.column("word").to_numpy()
    by_word = np.argsort(word)
    # The most frequent is last; words that are not known come before all others, as rank 0.
    shared = sets.sparkSession.sparkContext.broadcast((word[by_word], (len(word) - np.arange(len(word)))[by_word]))

    def run(batches):
        held, rank = shared.value
        for batch in (b.slice(start, stop - start) for b in batches for start, stop in spans(pc.list_value_length(b.column(1)).to_numpy(), RANKED)):
            lists = batch.column(1)
            size, word = np.diff(lists.offsets.to_numpy()), lists.flatten().to_numpy()
            start = np.cumsum(size) - size
            row = np.repeat(np.arange(len(size)), size)
            place = np.minimum(np.searchsorted(held, word), max(len(held) - 1, 0))
            often = np.where(held[place] == word, rank[place], 0) if len(held) else np.zeros(len(word), np.int64)
            # Row, rank and place in the row (words ascend there) in one number.
            order = np.sort(row << 46 | often << 28 | (np.arange(len(word)) - start[row])) & (1 << 28) - 1
            at = np.arange(len(word)) - start[row]
            kept = at < (size - np.ceil(share * size - 1e-9))[row] + 1
            row, at = row[kept], at[kept]
            yield pa.RecordBatch.from_arrays([pa.array(word[start[row] + order[kept]]), batch.column(0).take(pa.array(row)), pa.array(size[row].astype(np.int32)), pa.array((at + 1).astype(np.int32))], ["word", "set", "size", "at"])

    return sets.select("set", "words").mapInArrow(run, "word long, set long, size int, at int")


def alike_sets(sets: DataFrame, distance: float) -> DataFrame:
    """(set_a, set_b, size_a, size_b, met): pairs of different sets, each once, with all that are within a Jaccard distance; set_a is the smaller one. Kept.

    Similar sets of sizes m and n have q * (m + n) words in common at least, q being share / (1 + share). So the smaller one, of
    m words, has one of them among its m - 2 * q * m + 1 rarest, and the larger one among its n - share * n + 1 rarest.
    """
    share = 1 - distance
    q = share / (1 + share)
    some = rarest(sets, share)
    a, b = (some.select("word", *(F.col(c).alias(f"{c}_{x}") for c in ("set", "size", "at"))) for x in "ab")
    least = q * (F.col("size_a") + F.col("size_b")) - 1e-6
    taken_a, taken_b = F.col("size_a") - F.ceil(2 * q * F.col("size_a") - 1e-9) + 1, F.col("size_b") - F.ceil(share * F.col("size_b") - 1e-9) + 1
    # They can share the words up to this one, and those after it, at the most.
    common = F.least("at_a", "at_b") + F.least(F.col("size_a") - F.col("at_a"), F.col("size_b") - F.col("at_b"))
    # One condition on both sides, so that nothing is filtered before the exchange and both sides share it.
    smaller = (F.col("size_a") < F.col("size_b")) | ((F.col("size_a") == F.col("size_b")) & (F.col("set_a") < F.col("set_b")))
    met = a.join(b, "word").filter(F.when(smaller, (F.col("at_a") <= taken_a) & (common >= least)).otherwise(False))
    met = met.groupBy("set_a", "set_b", "size_a", "size_b").agg(F.count(F.lit(1)).alias("met"))
    # Besides the rare words in which they have met, they can share what comes after the rare words of one of them.
    return keep(met.filter(F.col("met") + F.greatest(F.col("size_a") - taken_a, F.col("size_b") - taken_b) >= least), "sets-alike")


def near_sets(pairs: DataFrame, sets: DataFrame, distance: float) -> DataFrame:
    """(set_a, set_b, distance) of pairs (set_a, set_b, size_a, ..) within a Jaccard distance. Kept; pairs must be kept."""
    # Words of pairs travel in as many lots as keep each one near the size of all sets.
    lots = min(LOTS, 1 + int((pairs.agg(F.sum("size_a")).first()[0] or 0) // (sets.agg(F.sum("size")).first()[0] or 1)))
    ids = keep(pairs.select(F.explode(F.array("set_a", "set_b")).alias("set")).distinct(), "sets-asked")
    asked = sets.join(few(ids), "set", "left_semi")
    of_a, of_b = (asked.select(F.col("set").alias(f"set_{x}"), F.col("words").alias(f"words_{x}")) for x in "ab")
    apart = 1 - F.col("common") / (F.size("words_a") + F.size("words_b") - F.col("common"))
    near = []
    for lot in range(lots):
        both = pairs.filter(F.pmod(F.xxhash64("set_a"), F.lit(lots)) == lot).select("set_a", "set_b").join(of_a, "set_a").join(of_b, "set_b")
        both = both.withColumn("common", F.size(F.array_intersect("words_a", "words_b"))).select("set_a", "set_b", apart.alias("distance"))
        near.append(keep(both.filter(F.col("distance") < distance), "sets-near"))
    forget(ids)
    return reduce(DataFrame.unionByName, near)


def near_copies(docs: DataFrame, distance: float = 0.2) -> DataFrame:
    """(a, b, distance): pairs of documents whose sets of words are within a Jaccard distance; a < b. Exact."""
    of, sets, kept = word_sets(docs)
    a, b = of.toDF("doc_a", "set_a"), of.toDF("doc_b", "set_b")
    equal = a.join(b, F.col("set_a") == F.col("set_b")).filter("doc_a < doc_b").select("doc_a", "doc_b", F.lit(0.0).alias("distance"))
    pairs = alike_sets(sets, distance)
    near = near_sets(pairs, sets, distance).join(a, "set_a").join(b, "set_b").filter("doc_a <> doc_b").select("doc_a", "doc_b", "distance")
    forget(pairs, *kept)
    return equal.unionByName(near).select(F.least("doc_a", "doc_b").alias("a"), F.greatest("doc_a", "doc_b").alias("b"), F.round("distance", 6).alias("distance"))


def without_copies(docs: DataFrame) -> DataFrame:
    """docs without later copies: of equal texts the least id stays, and of near copies among those the lesser id of each pair.

    A set of words needs one near set with a lesser id to go, so the likeliest one is looked at first, and the others only for sets that
    stay then. Equal texts have equal sets; they are told by themselves only for texts without words.
    """
    first = docs.filter("text is not null").groupBy(F.md5("text").alias("_text")).agg(F.min("doc_id").alias("doc_id")).select("doc_id").distinct()
    of, sets, kept = word_sets(docs)
    pairs = alike_sets(sets, 0.2)
    least = keep(of.groupBy("set").agg(F.min("doc_id").alias("least")), "sets-least")
    ways = [pairs.select(F.col(f"set_{x}").alias("set_a"), F.col(f"set_{y}").alias("set_b"), F.col(f"size_{x}").alias("size_a"), (F.col("met") / F.col("size_a")).alias("met")) for x, y in ("ab", "ba")]
    both = ways[0].unionByName(ways[1])
    for x in "ab":
        both = both.join(least.toDF(f"set_{x}", f"least_{x}"), f"set_{x}")
    earlier = keep(both.filter("least_b < least_a").select("set_a", "set_b", "size_a", "met"), "sets-earlier")
    best = keep(earlier.groupBy("set_a", "size_a").agg(F.max_by("set_b", F.struct("met", "set_b")).alias("set_b")), "sets-likeliest")
    gone = near_sets(best, sets, 0.2).select("set_a")
    rest = keep(earlier.join(gone, "set_a", "left_anti").join(best, ["set_a", "set_b"], "left_anti"), "sets-left")
    gone = gone.union(near_sets(rest, sets, 0.2).select("set_a")).distinct().select(F.col("set_a").alias("set"), F.lit(True).alias("gone"))
    later = of.join(least, "set").join(gone, "set", "left").filter("gone or doc_id > least").select("doc_id")
    stay = keep(first.join(later, "doc_id", "left_anti"), "documents-left")
    forget(pairs, earlier, best, rest, *kept)
    return docs.join(few(stay), "doc_id", "left_semi")
