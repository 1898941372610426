"""Metadata as standard tables: appended Parquet by kind and run, and reports over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def append(spark: SparkSession, path: str, run: str, kind: str, df: DataFrame) -> None:
    df.withColumn("run_id", F.lit(run)).write.mode("append").partitionBy("run_id").parquet(f"{path}/{kind}")


def leaderboard(metrics: DataFrame) -> DataFrame:
    """metrics (run_id, config_id, loss) with the rank in its run; NaN last."""
    return metrics.withColumn("rank", F.row_number().over(Window.partitionBy("run_id").orderBy(F.nanvl("loss", F.lit(float("inf"))), "config_id")))


def failures(expected: DataFrame, done: DataFrame) -> DataFrame:
    """Expected passes (config_id, epoch, shard) that were not logged."""
    return expected.join(done, ["config_id", "epoch", "shard"], "left_anti")


def lineage(passes: DataFrame) -> DataFrame:
    """Each pass with the shard its state came from."""
    return passes.withColumn("from_shard", F.lag("shard").over(Window.partitionBy("config_id").orderBy("epoch", "hop")))


def progress(passes: DataFrame, total: int) -> DataFrame:
    return passes.groupBy("config_id").agg((F.count(F.lit(1)) / F.lit(total)).alias("done"))


def export_json(df: DataFrame) -> DataFrame:
    """One JSON line a row, for other dashboards."""
    return df.select(F.to_json(F.struct(*sorted(df.columns))).alias("line"))
