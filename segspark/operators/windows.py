"""Token-bounded windows over sentences.

Input: sentences (doc_id, idx, n_tok) numbered from 1. A window costs two markers and, for each
sentence, its tokens and one marker. ``limits`` finds for every sentence the last one that fits in
a window starting there, by one range frame over running costs. Starts then follow from the limits
alone: in closed form where no window is shorter than the stride, else by a fold over the
document's limits. All of it keeps a document's rows together, so one exchange by document serves.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .sentences import cost


def limits(sents: DataFrame, capacity: int) -> DataFrame:
    """(doc_id, idx, n, stop): stop is the last sentence of the fullest window that starts at idx."""
    doc = Window.partitionBy("doc_id")
    body = sents.select("doc_id", "idx", cost(capacity).cast("long").alias("c"))
    end = body.groupBy("doc_id").agg((F.max("idx") + 1).alias("idx")).select("doc_id", "idx", F.lit(0).cast("long").alias("c"))
    both = body.unionByName(end)
    run = both.withColumn("before", F.coalesce(F.sum("c").over(doc.orderBy("idx").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    reach = F.max("idx").over(doc.orderBy("before").rangeBetween(0, capacity - 2)) - 1
    out = run.withColumn("stop", reach).withColumn("n", F.max("idx").over(doc) - 1)
    return out.filter("idx <= n").select("doc_id", "idx", F.col("n").cast("int").alias("n"), F.col("stop").cast("int").alias("stop"))


#: Starts that a fold gathers before it adds them to the others.
GATHER = 512


def _fold(step) -> Column:
    """Starts of a document from its array of stops; step(start, stop) gives the next start.

    Starts are gathered in short arrays, since each step copies the array that it adds to.
    """

    def add(starts: Column, _: Column) -> Column:
        last = F.element_at(starts, -1)
        stop = F.element_at(F.col("stops"), last)
        return F.when(stop >= F.col("n"), starts).otherwise(F.concat(starts, F.array(step(last, stop))))

    def gather(held: Column, _: Column) -> Column:
        # Each run begins with the last start of the one before; it is alone where the document's end has been reached.
        last = F.element_at(F.element_at(held, -1), -1)
        run = F.aggregate(F.sequence(F.lit(1), F.least(F.col("n"), F.lit(GATHER))), F.array(last), add)
        return F.when(F.element_at(F.col("stops"), last) >= F.col("n"), held).otherwise(F.concat(held, F.array(F.slice(run, F.lit(2), F.size(run)))))

    return F.flatten(F.aggregate(F.sequence(F.lit(1), F.ceil(F.col("n") / GATHER).cast("int")), F.array(F.array(F.lit(1))), gather))


def _windows(lims: DataFrame, starts: Column) -> DataFrame:
    docs = lims.groupBy("doc_id").agg(F.max("n").alias("n"), F.transform(F.array_sort(F.collect_list(F.struct("idx", "stop"))), lambda x: x["stop"]).alias("stops"))
    cut = docs.withColumn("starts", starts).select("doc_id", "n", "stops", F.posexplode("starts").alias("win", "start"))
    return cut.select("doc_id", (F.col("win") + 1).alias("win"), "start", F.element_at("stops", F.col("start")).alias("stop"), "n")


def form_sp(sents: DataFrame, capacity: int) -> DataFrame:
    """Windows that share one sentence: the next starts at the last sentence, or after it if it stands alone."""
    step = lambda start, stop: F.when(stop > start, stop).otherwise(stop + 1)
    return _windows(limits(sents, capacity), _fold(step))


def form_ss(sents: DataFrame, capacity: int, stride: int) -> DataFrame:
    """Windows whose starts are `stride` sentences apart; nearer where a window holds fewer, so none is skipped."""
    fold = _fold(lambda start, stop: F.least(start + stride, stop + 1))
    grid = F.sequence(F.lit(1), F.col("n"), F.lit(stride))
    closed = F.filter(grid, lambda s: (s == 1) | (F.element_at("stops", F.greatest(s - stride, F.lit(1))) < F.col("n")))
    gap = F.exists(grid, lambda s: (F.element_at("stops", s) < F.col("n")) & (F.element_at("stops", s) - s + 1 < stride))
    return _windows(limits(sents, capacity), F.when(gap, fold).otherwise(closed))


def form_fixed(sents: DataFrame, size: int, step: int) -> DataFrame:
    """Windows of a fixed number of sentences."""
    docs = sents.groupBy("doc_id").agg(F.max("idx").alias("n"))
    starts = F.filter(F.sequence(F.lit(1), F.col("n"), F.lit(step)), lambda s: (s == 1) | (s - step + size - 1 < F.col("n")))
    cut = docs.select("doc_id", "n", F.posexplode(starts).alias("win", "start"))
    return cut.select("doc_id", (F.col("win") + 1).alias("win"), "start", F.least(F.col("start") + size - 1, F.col("n")).alias("stop"), "n")


def gap_documents(sents: DataFrame, capacity: int, stride: int) -> DataFrame:
    """Documents where some window that doesn't end them holds fewer sentences than the stride."""
    wins = form_ss(sents, capacity, stride)
    return wins.filter((F.col("stop") < F.col("n")) & (F.col("stop") - F.col("start") + 1 < stride)).select("doc_id").distinct()


def members(wins: DataFrame) -> DataFrame:
    """One row for each sentence of each window."""
    rows = wins.select("doc_id", "win", "start", "stop", "n", F.explode(F.sequence("start", "stop")).alias("idx"))
    at = F.col("idx") - F.col("start") + 1
    return rows.select("doc_id", "win", "idx", at.alias("pos"), (F.col("stop") - F.col("start") + 1).alias("m"), "n", (F.col("idx") == F.col("stop")).alias("is_last"))


def deferred(mem: DataFrame) -> DataFrame:
    """Members of shared-sentence windows that keep their prediction: not a window's last, unless it ends the document or stands alone."""
    return mem.filter(~F.col("is_last") | (F.col("idx") == F.col("n")) | (F.col("m") == 1))


def coverage(mem: DataFrame) -> DataFrame:
    """(doc_id, idx): predictions, and how far the windows reach around the sentence."""
    first = F.col("idx") - F.col("pos") + 1
    return mem.groupBy("doc_id", "idx").agg(F.count(F.lit(1)).alias("predictions"), F.min(first).alias("sees_from"), F.max(first + F.col("m") - 1).alias("sees_to"))


def work(wins: DataFrame, sents: DataFrame, capacity: int) -> DataFrame:
    """Machine-independent cost: windows, member rows, tokens, squared tokens, predictions for each sentence."""
    costs = sents.select("doc_id", "idx", cost(capacity).alias("c"))
    per = members(wins).join(costs, ["doc_id", "idx"]).groupBy("doc_id", "win").agg((F.sum("c") + 2).alias("tokens"), F.count(F.lit(1)).alias("m"))
    out = per.agg(F.count(F.lit(1)).alias("windows"), F.sum("m").alias("member_rows"), F.sum("tokens").alias("tokens"), F.sum(F.col("tokens") * F.col("tokens")).alias("tokens_squared"))
    return out


def training_rows(gold: DataFrame, capacity: int) -> DataFrame:
    """(doc_id, win, idx, y, mask): mask 0 for a window's last sentence, so each label counts once, in the next window."""
    mem = members(form_sp(gold, capacity))
    lone = (F.col("m") == 1) & (F.col("idx") < F.col("n"))
    mask = F.when(F.col("is_last") & ~lone, 0).otherwise(1)
    return mem.withColumn("mask", mask).join(gold.select("doc_id", "idx", "y"), ["doc_id", "idx"]).select("doc_id", "win", "idx", "y", "mask")
