"""Chunks from decisions: text, sizes, and thresholds that give a wanted mean size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .metrics import segments


def build(sents: DataFrame, dec: DataFrame) -> DataFrame:
    """(doc_id, chunk_id, first, last, text, n_tok) in order of sentences."""
    rows = segments(dec).select("doc_id", "idx", "chunk_id").join(sents.select("doc_id", "idx", "text", "n_tok"), ["doc_id", "idx"])
    made = rows.groupBy("doc_id", "chunk_id").agg(F.min("idx").alias("first"), F.max("idx").alias("last"), F.array_sort(F.collect_list(F.struct("idx", "text"))).alias("s"), F.sum("n_tok").alias("n_tok"))
    return made.select("doc_id", "chunk_id", "first", "last", F.array_join(F.transform("s", lambda x: x["text"]), " ").alias("text"), "n_tok")


def stats(chunks: DataFrame) -> DataFrame:
    return chunks.agg(F.count(F.lit(1)).alias("chunks"), F.round(F.avg("n_tok"), 4).alias("mean_tok"), F.expr("percentile(n_tok, 0.5)").alias("median_tok"), F.max("n_tok").alias("max_tok"))


def calibrate(agg: DataFrame, sents: DataFrame, target: float) -> DataFrame:
    """(threshold, breaks): the probability that as many sentences reach as give chunks of about `target` tokens."""
    total = sents.agg(F.sum("n_tok").alias("tokens"), F.countDistinct("doc_id").alias("docs"))
    inner = agg.withColumn("_last", F.max("idx").over(Window.partitionBy("doc_id"))).filter("idx < _last")
    counts = inner.groupBy("p").agg(F.count(F.lit(1)).alias("n"))
    # Probabilities are rounded, so there are few different ones: the running count is over those.
    ranked = counts.withColumn("breaks", F.sum("n").over(Window.partitionBy().orderBy(F.desc("p"))))
    wanted = ranked.crossJoin(F.broadcast(total)).withColumn("need", F.greatest(F.round(F.col("tokens") / target) - F.col("docs"), F.lit(1)))
    return wanted.filter("breaks >= need").orderBy(F.desc("p")).limit(1).select(F.col("p").alias("threshold"), "breaks")
