"""The word-frequency baseline of language-model scoring, exact at any vocabulary size.

Words are lower-cased in A-Z only; every text adds one end token. A text's base score adds
log10((c + 1) / (N + V + 1)) over its tokens. The most frequent words, at most ``HOT``, reach the
tasks as a broadcast table; the counts of all other words are joined.

Defined results: a null or empty text is the end token alone; without training rows N = V = 0; columns called
like a result are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, keep, spans_of, text_bytes

#: At most this many words are broadcast (16 bytes each).
HOT = 1 << 18
END = -1
LARGEST = 400_000


def word_hash(word: bytes) -> int:
    h = xxhash.xxh3_64_intdigest(word)
    h -= (h >> 63) << 64
    return h if h != END else 0


def words_of(batch: pa.RecordBatch):
    """Of each text, its lower-cased words as bytes."""
    data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
    for a, b in spans_of(offsets):
        raw = data[offsets[a] : offsets[b]].tobytes().lower()
        at = (offsets[a : b + 1] - offsets[a]).tolist()
        for i in range(b - a):
            yield raw[at[i] : at[i + 1]].split()


def count_words(batches):
    from collections import Counter

    def send(seen):
        yield pa.RecordBatch.from_arrays([pa.array([word_hash(w) for w in seen], pa.int64()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])

    texts, seen = 0, Counter()
    for batch in batches:
        for words in words_of(batch):
            texts += 1
            seen.update(words)
            if len(seen) > LARGEST:
                yield from send(seen)
                seen = Counter()
    yield from send(seen)
    yield pa.RecordBatch.from_arrays([pa.array([END], pa.int64()), pa.array([texts], pa.int64())], ["word", "n"])


def vocabulary(texts: DataFrame) -> DataFrame:
    """(word, n): how often each token occurs in column ``text``."""
    counted = texts.select("text").mapInArrow(count_words, "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return counted.filter("n > 0")


def base_scores(scored: DataFrame, counts: DataFrame, hot: int = HOT) -> DataFrame:
    """scored (any columns, text among them; read once) with n_tokens, n_known, train_tokens and base_score; text goes."""
    spark = scored.sparkSession
    scored = scored.drop("n_tokens", "n_known", "train_tokens", "base_score")
    part_name, tail_name, row, more, extra = fresh(scored, "_part", "_tail", "_row", "_more", "_extra")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v"), F.coalesce(F.sum(F.when(F.col("word") == END, F.col("n"))), F.lit(0)).alias("ends")).first()
    rows = counts.orderBy(F.desc("n"), "word").limit(hot).toArrow()
    word, n = rows.column("word").to_numpy(), rows.column("n").to_numpy()
    order = np.argsort(word)
    table = spark.sparkContext.broadcast((word[order], n[order]))
    whole = len(word) == total.v
    floor = float(np.log10(total.n + total.v + 1))
    names = [f.name for f in scored.schema if f.name != "text"]

    def run(batches):
        word, n = table.value
        memo: dict[bytes, tuple[int, float]] = {}
        tails: dict[bytes, int] = {}
        for batch in batches:
            out = {"n_tokens": [], "n_known": [], "part": [], "tail": []}
            for words in words_of(batch):
                new = [w for w in set(words) if w not in memo and w not in tails]
                if new:
                    if len(memo) + len(tails) > LARGEST:
                        memo.clear(), tails.clear()
                        new = list(set(words))
                    h = np.array([word_hash(w) for w in new], np.int64)
                    at = np.minimum(np.searchsorted(word, h), max(len(word) - 1, 0))
                    c = np.where(word[at] == h, n[at], 0) if len(word) else np.zeros(len(h), np.int64)
                    memo.update(zip(new, np.log10(c + 1.0).tolist(), strict=True))
                    for w, x, y in zip(new, c.tolist(), h.tolist(), strict=True):
                        if not x:
                            tails[w] = y
                tail = [tails[w] for w in words if w in tails]
                out["n_tokens"].append(len(words) + 1)
                out["n_known"].append(len(words) - len(tail) + (total.ends > 0))
                out["part"].append(sum(map(memo.__getitem__, words)) + np.log10(total.ends + 1.0) - (len(words) + 1) * floor)
                out["tail"].append([] if whole else tail)
            columns = [batch.column(batch.schema.get_field_index(x)) for x in names]
            made = [pa.array(out["n_tokens"], pa.int64()), pa.array(out["n_known"], pa.int64()), pa.array(out["part"], pa.float64()), pa.array(out["tail"], pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns + made, [*names, "n_tokens", "n_known", part_name, tail_name])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in scored.schema if f.name != "text")
    first = scored.mapInArrow(run, f"{schema}, n_tokens long, n_known long, `{part_name}` double, `{tail_name}` array<long>")
    if whole:
        out = first.withColumnRenamed(part_name, "base_score").drop(tail_name)
    else:
        first = keep(first.withColumn(row, F.monotonically_increasing_id()), "unigram-rows")
        rare = first.select(row, F.explode(tail_name).alias("word")).join(counts, "word").groupBy(row).agg(F.count(F.lit(1)).alias(more), F.sum(F.log10(F.col("n") + 1)).alias(extra))
        out = first.join(rare, row, "left").withColumn("n_known", F.col("n_known") + F.coalesce(more, F.lit(0))).withColumn("base_score", F.col(part_name) + F.coalesce(extra, F.lit(0.0))).drop(row, part_name, tail_name, more, extra)
    return out.withColumn("train_tokens", F.lit(int(total.n)).cast("long"))
