"""Measures over predictions (label, prediction): one aggregation each."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def binary(predictions: DataFrame, at: float = 0.5) -> DataFrame:
    """rows, accuracy, balanced_accuracy, log_loss, and the confusion counts."""
    y, p = F.col("label"), F.least(F.greatest(F.col("prediction"), F.lit(1e-12)), F.lit(1 - 1e-12))
    hit = F.col("prediction") >= at
    c = lambda cond: F.sum(cond.cast("long"))
    t = predictions.agg(F.count(F.lit(1)).alias("rows"), c(hit & (y == 1)).alias("tp"), c(hit & (y == 0)).alias("fp"), c(~hit & (y == 1)).alias("fn"), c(~hit & (y == 0)).alias("tn"), F.avg(-(y * F.log(p) + (1 - y) * F.log(1 - p))).alias("log_loss"))
    return t.withColumn("accuracy", (F.col("tp") + F.col("tn")) / F.col("rows")).withColumn("balanced_accuracy", (F.col("tp") / (F.col("tp") + F.col("fn")) + F.col("tn") / (F.col("tn") + F.col("fp"))) / 2)


def auc(predictions: DataFrame) -> DataFrame:
    """Area under the ROC curve from counts by score: ties count half. Running sums are over distinct scores."""
    by = predictions.groupBy("prediction").agg(F.sum("label").alias("pos"), F.sum(1 - F.col("label")).alias("neg"))
    by = by.withColumn("_part", F.floor(F.col("prediction") * 256))
    parts = by.groupBy("_part").agg(F.sum("neg").alias("n"))  # at most 257 rows for scores in [0, 1]
    base = parts.withColumn("base", F.coalesce(F.sum("n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("_part", "base")
    w = Window.partitionBy("_part").orderBy("prediction").rowsBetween(Window.unboundedPreceding, -1)
    below = by.join(F.broadcast(base), "_part").withColumn("below", F.col("base") + F.coalesce(F.sum("neg").over(w), F.lit(0)))
    return below.agg((F.sum(F.col("pos") * (F.col("below") + F.col("neg") / 2)) / (F.sum("pos") * F.sum("neg"))).alias("auc"))


def regression(predictions: DataFrame) -> DataFrame:
    e = F.col("label") - F.col("prediction")
    return predictions.agg(F.avg(e * e).alias("mse"), (1 - F.sum(e * e) / (F.count(F.lit(1)) * F.var_pop("label"))).alias("r2"))
