"""Structured Streaming: ingest into shards, windows, late data, dedup, promotion and continuous retraining.

Each function starts a query with availableNow and returns it; out and checkpoint are folders that all nodes share.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from modelsweep.sources.catalog import md5_key


def source(spark: SparkSession, src_dir: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(src_dir).withColumn("at", F.col("ts").cast("timestamp"))


def _start(df: DataFrame, out: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    return df.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def ingest_shards(stream: DataFrame, n_shards: int, out: str, checkpoint: str, seed: int = 7) -> StreamingQuery:
    """Hash shards need no state: the same assignment as in batch."""
    return _start(stream.withColumn("shard", (md5_key(seed, "event_id") % n_shards).cast("int")).drop("at"), out, checkpoint)


def windows(stream: DataFrame, length: str, slide: str | None, delay: str, out: str, checkpoint: str) -> StreamingQuery:
    w = F.window("at", length, slide) if slide else F.window("at", length)
    t = stream.withWatermark("at", delay).groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return _start(t.select("user_id", F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "n", "total"), out, checkpoint)


def sessions(stream: DataFrame, gap: str, delay: str, out: str, checkpoint: str) -> StreamingQuery:
    t = stream.withWatermark("at", delay).groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _start(t.select("user_id", F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "n"), out, checkpoint)


def dedup(stream: DataFrame, delay: str, out: str, checkpoint: str) -> StreamingQuery:
    return _start(stream.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"]).drop("at"), out, checkpoint)


def enrich(stream: DataFrame, static: DataFrame, key: str, out: str, checkpoint: str) -> StreamingQuery:
    return _start(stream.drop("at").join(static, key, "left"), out, checkpoint)


def join_streams(left: DataFrame, right: DataFrame, delay: str, within: str, out: str, checkpoint: str) -> StreamingQuery:
    """Rows of two streams (user_id, at and an id each) of one user, the right one at most `within` after the left one. Watermarks
    on both sides let the state go."""
    a = left.withWatermark("at", delay).select("user_id", F.col("at").alias("left_at"), F.col("event_id").alias("left_id")).alias("a")
    b = right.withWatermark("at", delay).select("user_id", F.col("at").alias("right_at"), F.col("event_id").alias("right_id")).alias("b")
    met = a.join(b, F.expr(f"a.user_id = b.user_id AND right_at >= left_at AND right_at <= left_at + INTERVAL {within}"))
    return _start(met.select(F.col("a.user_id").alias("user_id"), "left_id", "right_id"), out, checkpoint)


def sgd_by_key(stream: DataFrame, keys: int, lr: float, out: str, checkpoint: str) -> StreamingQuery:
    """A line a key (user_id mod keys), one step a row in the order of time and id; after each micro-batch the state of the keys that
    had rows: key, steps, w, b. State: three numbers a key."""
    import pandas as pd

    def step(key, batches, state):
        w, b, n = state.get if state.exists else (0.0, 0.0, 0)
        rows = pd.concat(list(batches)).sort_values(["at", "event_id"])
        for x in (rows["value"] / 100).tolist():
            e = w * x + b - (2 * x + 0.5)
            w, b, n = w - lr * e * x, b - lr * e, n + 1
        state.update((w, b, n))
        yield pd.DataFrame({"key": [key[0]], "steps": [n], "w": [w], "b": [b]})

    keyed = stream.select((F.col("user_id") % keys).alias("key"), "at", "event_id", "value")
    return _start(keyed.groupBy("key").applyInPandasWithState(step, "key long, steps long, w double, b double", "w double, b double, n long", "append", "NoTimeout"), out, checkpoint)


def retrain(stream: DataFrame, config: dict, checkpoint: str, on_state) -> StreamingQuery:
    """Every micro-batch is one more shard: the model passes over it once. on_state(batch, payload) gets each new state.

    States stand beside the stream's checkpoint, named by batch: a stream that starts again goes on from the state before its batch,
    and a batch that runs twice gives the same state twice."""
    from modelsweep.sources import files

    def one(batch: DataFrame, number: int) -> None:
        from modelsweep.operators.rotation import fit_waves
        from modelsweep.operators.shards import assign

        try:
            before = files.get(f"{checkpoint}/models/batch-{number - 1:09d}.bin")
        except OSError:
            before = None
        rows = batch.select(F.col("event_id").alias("row_id"), F.array(F.col("value") / 100).alias("features"), (2 * F.col("value") / 100 + 0.5).alias("label"))
        c = int(config["config_id"])
        payload = fit_waves(assign(rows, 1), 1, [config], 1, start={c: before} if before else None).states[c]
        files.put(f"{checkpoint}/models/batch-{number:09d}.bin", payload)
        on_state(number, payload)

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def promotions(metrics: DataFrame, eta: int, out: str, checkpoint: str) -> StreamingQuery:
    """metrics (config_id, rung, loss) -> (config_id, rung + 1) as soon as a configuration is in the best 1/eta that reached its rung.
    State: each rung's losses and who has moved, so it grows with configurations, not with data."""
    import pandas as pd

    def step(key, batches, state):
        losses, moved = (dict(zip(state.get[0], state.get[1])), set(state.get[2])) if state.exists else ({}, set())
        for b in batches:
            losses.update(zip(b["config_id"].tolist(), b["loss"].tolist()))
        ranked = sorted(losses, key=lambda c: (losses[c], c))
        new = [c for c in ranked[: len(ranked) // eta] if c not in moved]
        state.update((list(losses), list(losses.values()), sorted(moved | set(new))))
        yield pd.DataFrame({"config_id": new, "rung": [key[0] + 1] * len(new)})

    t = metrics.groupBy("rung").applyInPandasWithState(step, "config_id int, rung int", "ids array<int>, losses array<double>, moved array<int>", "append", "NoTimeout")
    return _start(t, out, checkpoint)
