"""Accuracy of boundaries, and the cost of finding them. A document's last sentence never counts."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def judged(dec: DataFrame, gold: DataFrame) -> DataFrame:
    """(doc_id, idx, y, hit) without each document's last sentence."""
    last = F.max("idx").over(Window.partitionBy("doc_id"))
    kept = gold.withColumn("_last", last).filter("idx < _last").drop("_last")
    return kept.join(dec.select("doc_id", "idx", F.col("is_break").cast("int").alias("hit")), ["doc_id", "idx"])


def tallies() -> list[Column]:
    return [
        F.coalesce(F.sum(F.when((F.col("y") == 1) & (F.col("hit") == 1), 1).otherwise(0)), F.lit(0)).alias("tp"),
        F.coalesce(F.sum(F.when((F.col("y") == 0) & (F.col("hit") == 1), 1).otherwise(0)), F.lit(0)).alias("fp"),
        F.coalesce(F.sum(F.when((F.col("y") == 1) & (F.col("hit") == 0), 1).otherwise(0)), F.lit(0)).alias("fn"),
    ]


def rates(df: DataFrame) -> DataFrame:
    """df (tp, fp, fn) with precision, recall and f1 in percent; 0 where nothing is there to divide by."""
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    share = lambda a, b: F.round(F.when(b > 0, 100.0 * a / b).otherwise(0.0), 2)
    return df.withColumns({"precision": share(tp, tp + fp), "recall": share(tp, tp + fn), "f1": share(2 * tp, 2 * tp + fp + fn)})


def prf(dec: DataFrame, gold: DataFrame, *by: str) -> DataFrame:
    rows = judged(dec, gold)
    return rates(rows.groupBy(*by).agg(*tallies()) if by else rows.agg(*tallies()))


def relative_gain(a: Column, b: Column) -> Column:
    return F.round((a - b) / b, 6)


def segments(dec: DataFrame) -> DataFrame:
    """dec with chunk_id: 1 and one more after each break."""
    before = Window.partitionBy("doc_id").orderBy("idx").rowsBetween(Window.unboundedPreceding, -1)
    return dec.withColumn("chunk_id", (1 + F.coalesce(F.sum(F.col("is_break").cast("int")).over(before), F.lit(0))).cast("int"))


def window_errors(dec: DataFrame, gold: DataFrame, k: int) -> DataFrame:
    """pk and window_diff (percent) with a probe of k sentences, over all documents longer than k."""
    both = dec.join(gold.select("doc_id", "idx", "y"), ["doc_id", "idx"])
    by = Window.partitionBy("doc_id").orderBy("idx")
    run = by.rowsBetween(Window.unboundedPreceding, -1)
    ids = both.select("doc_id", "idx", F.coalesce(F.sum("y").over(run), F.lit(0)).alias("g"), F.coalesce(F.sum(F.col("is_break").cast("int")).over(run), F.lit(0)).alias("h"))
    probes = ids.select((F.lead("g", k).over(by) - F.col("g")).alias("g"), (F.lead("h", k).over(by) - F.col("h")).alias("h")).filter("g is not null")
    pk = F.avg(((F.col("g") == 0) != (F.col("h") == 0)).cast("double"))
    wd = F.avg((F.col("g") != F.col("h")).cast("double"))
    return probes.agg(F.count(F.lit(1)).alias("probes"), F.round(100 * pk, 4).alias("pk"), F.round(100 * wd, 4).alias("window_diff"))


def seconds(run: DataFrame) -> float:
    """Wall seconds of computing all of run, without keeping it."""
    began = time.perf_counter()
    run.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def docs_per_minute(run: DataFrame, n_docs: int) -> float:
    return 60.0 * n_docs / max(seconds(run), 1e-9)


def call_cost(calls: Column, tokens: Column, per_call: float, per_token: float) -> Column:
    return calls * per_call + tokens * per_token
