"""Where training runs relative to the data system: inside SQL, half inside, on its files, or on an export."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from modelsweep.functions.learners import Pass, load
from modelsweep.operators import baselines, rotation
from modelsweep.operators.rotation import RunResult


@udtf(returnType="config_id int, w double, b double")
class TrainSgd:
    """Trains one linear configuration over the rows of its partition, which arrive in order; holds a thousand of them."""

    def __init__(self):
        self.x, self.y, self.config, self.one = [], [], None, None

    def _feed(self):
        self.one.feed(np.array(self.x)[:, None], np.array(self.y))
        self.x, self.y = [], []

    def eval(self, row):
        if self.one is None:
            self.config = json.loads(row["config"])
            self.one = Pass(None, self.config)
        self.x.append(row["x"])
        self.y.append(row["y"])
        if len(self.y) == 1000:
            self._feed()

    def terminate(self):
        if self.one:
            if self.y:
                self._feed()
            state = load(self.one.finish()[0])
            yield self.config["config_id"], round(float(state["weights"]["w"][0]), 6), round(float(state["weights"]["b"][0]), 6)


def inside(spark: SparkSession, shards: DataFrame, configs: list[dict]) -> DataFrame:
    """Everything in SQL: a table function trains each configuration over the shards in turn. The batch size must divide the
    shards' sizes, or batches would reach over a shard's end."""
    spark.udtf.register("train_sgd", TrainSgd)
    shards.select("shard", "pos", F.col("features")[0].alias("x"), F.col("label").alias("y")).createOrReplaceTempView("training_rows")
    spark.createDataFrame([(int(c["config_id"]), json.dumps(c)) for c in configs], "config_id int, config string").createOrReplaceTempView("training_configs")
    return spark.sql("SELECT * FROM train_sgd(TABLE(SELECT c.config_id, c.config, r.shard, r.pos, r.x, r.y FROM training_rows r CROSS JOIN training_configs c) PARTITION BY config_id ORDER BY (shard, pos))")


def partial(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> RunResult:
    """Data in a view of the catalog, the loop outside: each wave is a query over the view."""
    shards.createOrReplaceTempView("training_shards")
    return rotation.fit_waves(shards.sparkSession.table("training_shards"), p, configs, epochs)


def direct_files(shards: DataFrame, p: int, configs: list[dict], epochs: int, path: str | None = None) -> RunResult:
    """Tasks read the table's own files and no engine touches a row; Spark only schedules them. path: where the table of shards stands
    (a folder a shard); it is written first if it does not."""
    return baselines.remote_read(shards, p, configs, epochs, path=path or rotation.store_shards(shards, "table"))


def export(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> RunResult:
    """Write the shards out once, then rotate over the copy."""
    return export_to(shards, p, configs, epochs)[0]


def export_to(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> tuple[RunResult, str]:
    """export, and where the copy stands."""
    path = rotation.store_shards(shards, "export")
    return rotation.fit_waves(shards.sparkSession.read.parquet(path), p, configs, epochs), path


def pack_batches(shards: DataFrame, batch: int) -> DataFrame:
    """A row a mini-batch: shard, batch, x array, y array, in pos order."""
    rows = F.array_sort(F.collect_list(F.struct("pos", F.col("features")[0].alias("x"), F.col("label").alias("y"))))
    packed = shards.groupBy("shard", F.expr(f"pos div {batch}").alias("batch")).agg(rows.alias("rows"))
    return packed.select("shard", "batch", F.col("rows.x").alias("x"), F.col("rows.y").alias("y"))


def compare(spark: SparkSession, results: list[tuple]) -> DataFrame:
    """(mode, ms, bytes_written, copies, governed) rows with on_frontier: no other mode is at least as good in all three costs."""
    t = spark.createDataFrame(results, "mode string, ms double, bytes_written long, copies int, governed int")
    a, b = t.alias("a"), t.alias("b")
    better = F.expr("b.ms <= a.ms AND b.bytes_written <= a.bytes_written AND b.governed >= a.governed AND (b.ms < a.ms OR b.bytes_written < a.bytes_written OR b.governed > a.governed)")
    beaten = a.join(b, better, "left_semi").select("mode")
    return t.join(beaten.withColumn("beaten", F.lit(True)), "mode", "left").withColumn("on_frontier", F.col("beaten").isNull()).drop("beaten")
