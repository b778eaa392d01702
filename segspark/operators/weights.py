"""Weights by position in a window, and the combination of a sentence's predictions.

``edge`` is the distance to the nearer end of the window. Linear and polynomial weights rise from
``eps`` at the ends to 1 at distance ``ramp``; loss-based weights follow how well positions were
predicted on validation data. The combined probability is the weighted mean (or, on request, the
plain weighted sum).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

RAMP, POWER, EPS = 3, 2.0, 0.05
DEEPEST = 15


def tidy(x: Column) -> Column:
    """Six digits; the small addend settles ties alike in whatever order sums were made."""
    return F.round(x + 1e-10, 6)


def edge(pos: Column, m: Column) -> Column:
    return F.least(pos - 1, m - pos)


def uniform() -> Column:
    return F.lit(1.0)


def _share(pos: Column, m: Column, ramp) -> Column:
    return F.least(edge(pos, m), F.lit(ramp)) / F.lit(float(ramp))


def linear(pos: Column, m: Column, ramp: int = RAMP, eps: float = EPS) -> Column:
    return eps + (1 - eps) * _share(pos, m, ramp)


def polynomial(pos: Column, m: Column, ramp: int = RAMP, power: float = POWER, eps: float = EPS) -> Column:
    return eps + (1 - eps) * (1 - F.pow(1 - _share(pos, m, ramp), F.lit(power)))


def cross_entropy(p: Column, y: Column) -> Column:
    safe = F.greatest(F.least(p, F.lit(1 - 1e-7)), F.lit(1e-7))
    return F.when(y == 1, -F.log(safe)).otherwise(-F.log(1 - safe))


def position_loss(preds: DataFrame, deepest: int = DEEPEST) -> DataFrame:
    """(side, dist, avg_loss, n) of preds (pos, m, p, y); a middle position counts as left."""
    left = F.col("pos") - 1 <= F.col("m") - F.col("pos")
    rows = preds.select(F.when(left, "left").otherwise("right").alias("side"), F.least(edge(F.col("pos"), F.col("m")), F.lit(deepest)).alias("dist"), cross_entropy(F.col("p"), F.col("y")).alias("loss"))
    return rows.groupBy("side", "dist").agg(F.round(F.avg("loss"), 6).alias("avg_loss"), F.count(F.lit(1)).alias("n"))


def complement(loss: DataFrame, mode: str = "minmax") -> DataFrame:
    """loss with c: 0 where predictions are worst, 1 where best (minmax), or 1 - loss / largest loss (share)."""
    every = Window.partitionBy()
    top, low = F.max("avg_loss").over(every), F.min("avg_loss").over(every)
    c = (top - F.col("avg_loss")) / (top - low) if mode == "minmax" else 1 - F.col("avg_loss") / top
    even = top == low if mode == "minmax" else top == 0
    return loss.withColumn("c", F.round(F.when(even, 1.0).otherwise(c), 6))


def loss_weights(comp: DataFrame, sizes: DataFrame, ramp: int = RAMP, eps: float = EPS, deepest: int = DEEPEST, balanced: bool = False, clamp_middle: bool = False) -> DataFrame:
    """(m, pos, w) for each window size m of sizes; comp: (side, dist, c). Positions never seen count as best."""
    rows = sizes.select("m", F.explode(F.sequence(F.lit(1), F.col("m"))).alias("pos"))
    left = F.col("pos") - 1 <= F.col("m") - F.col("pos")
    rows = rows.withColumn("side", F.when(left, "left").otherwise("right")).withColumn("dist", F.least(edge(F.col("pos"), F.col("m")), F.lit(deepest)))
    rows = rows.join(F.broadcast(comp.select("side", "dist", "c")), ["side", "dist"], "left").withColumn("c", F.coalesce("c", F.lit(1.0)))
    arm = F.least(F.lit(ramp), F.floor(F.col("m") / 2)) if balanced else F.lit(ramp)
    by_m = Window.partitionBy("m")
    up = F.max("c").over(by_m.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    down = F.max("c").over(by_m.orderBy("pos").rowsBetween(0, Window.unboundedFollowing))
    inner = F.max(F.when((F.col("pos") > arm) & (F.col("pos") <= F.col("m") - arm), F.col("c"))).over(by_m)
    middle = F.greatest(inner, F.max(F.when(F.col("pos") <= arm, F.col("c"))).over(by_m), F.max(F.when(F.col("pos") > F.col("m") - arm, F.col("c"))).over(by_m)) if clamp_middle else inner
    best = F.when(F.col("pos") <= arm, up).when(F.col("pos") > F.col("m") - arm, down).otherwise(middle)
    return rows.select("m", "pos", tidy(eps + (1 - eps) * best).alias("w"))


def aggregate(preds: DataFrame, weight: Column, normalize: bool = True) -> DataFrame:
    """(doc_id, idx, p): one probability for each sentence of preds (doc_id, win, idx, pos, m, p)."""
    rows = preds.select("doc_id", "idx", "p", weight.alias("w"))
    top, below = F.sum(F.col("w") * F.col("p")), F.sum("w")
    return rows.groupBy("doc_id", "idx").agg(tidy(top / below if normalize else top).alias("p"))


def combine(preds: DataFrame, how: str, threshold: float = 0.5) -> DataFrame:
    """(doc_id, idx, p) by max, min, vote (share of predictions at the threshold) or center (the deepest one; least window first)."""
    by = preds.groupBy("doc_id", "idx")
    if how == "center":
        p = F.max_by("p", F.struct(edge(F.col("pos"), F.col("m")).alias("d"), (-F.col("win")).alias("w")))
    else:
        p = {"max": F.max("p"), "min": F.min("p"), "vote": F.round(F.avg((F.col("p") >= threshold).cast("double")), 6)}[how]
    return by.agg(p.alias("p"))


def decide(agg: DataFrame, threshold: float = 0.5) -> DataFrame:
    return agg.withColumn("is_break", F.col("p") >= threshold)


def register_sql(spark: SparkSession) -> None:
    """The weights as SQL functions; Catalyst inlines them."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edge_distance(pos INT, m INT) RETURNS INT RETURN least(pos - 1, m - pos)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION linear_weight(pos INT, m INT, ramp INT, eps DOUBLE) RETURNS DOUBLE RETURN eps + (1 - eps) * least(least(pos - 1, m - pos), ramp) / ramp")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION polynomial_weight(pos INT, m INT, ramp INT, degree DOUBLE, eps DOUBLE) RETURNS DOUBLE RETURN eps + (1 - eps) * (1 - pow(1 - least(least(pos - 1, m - pos), ramp) / ramp, degree))")
