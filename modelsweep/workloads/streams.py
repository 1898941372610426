"""Streams over the events table, compared with batch."""

from __future__ import annotations

from pyspark.sql import functions as F

from modelsweep.registry import query
from modelsweep.sources import catalog
from modelsweep.streaming import ingest


def _stream(spark, sf_dir, files: int = 3):
    """The events as files in time order, read back as a stream."""
    events = catalog.table(spark, sf_dir, "events")
    src = catalog.work_path(spark, "events")
    events.repartitionByRange(files, "ts").sortWithinPartitions("ts").write.parquet(src)
    return ingest.source(spark, src, events.schema, files)


def _places(spark):
    return catalog.work_path(spark, "out"), catalog.work_path(spark, "stream-state")


@query("str1_ingest_shards", "SELECT event_id, (('0x'||substr(md5('7:'||event_id),1,8))::bigint % 4)::int AS shard FROM events")
def str1(spark, sf_dir):
    out, state = _places(spark)
    ingest.ingest_shards(_stream(spark, sf_dir), 4, out, state).awaitTermination()
    return spark.read.parquet(out).select("event_id", "shard")


_CLOSED = "WHERE w_end <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY"


@query("str2_tumbling", f"WITH w AS (SELECT user_id, time_bucket(INTERVAL '3 days', ts, TIMESTAMP '1970-01-01') AS w_start, w_start + INTERVAL 3 DAYS AS w_end, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL) SELECT user_id, w_start, n, total FROM w {_CLOSED}")
def str2(spark, sf_dir):
    """Windows that the watermark has closed."""
    out, state = _places(spark)
    ingest.windows(_stream(spark, sf_dir), "3 days", None, "1 day", out, state).awaitTermination()
    return spark.read.parquet(out).select("user_id", F.col("w_start").cast("timestamp_ntz").alias("w_start"), "n", F.round("total", 4).alias("total"))


@query("str3_sliding", f"WITH w AS (SELECT user_id, time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') - INTERVAL 1 DAY * k AS w_start, w_start + INTERVAL 3 DAYS AS w_end, count(*) AS n FROM events, range(3) t(k) GROUP BY ALL) SELECT user_id, w_start, n FROM w {_CLOSED}")
def str3(spark, sf_dir):
    out, state = _places(spark)
    ingest.windows(_stream(spark, sf_dir), "3 days", "1 day", "1 day", out, state).awaitTermination()
    return spark.read.parquet(out).select("user_id", F.col("w_start").cast("timestamp_ntz").alias("w_start"), "n")


@query("str6_dedup_and_enrich", "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey")
def str6(spark, sf_dir):
    out, state = _places(spark)
    static = catalog.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    ingest.enrich(_stream(spark, sf_dir), static, "user_id", out, state).awaitTermination()
    return spark.read.parquet(out).select("event_id", "c_mktsegment")


@query("str8_continuous_retraining")
def str8(spark, sf_dir):
    """A model that passes over each micro-batch once; its weights after each."""
    from modelsweep.functions.learners import load

    seen = []
    _, state = _places(spark)
    ingest.retrain(_stream(spark, sf_dir), {"config_id": 0, "arch": "linear", "lr": 0.1, "batch_size": 100}, state, lambda n, p: seen.append((n, float(load(p)["weights"]["w"][0])))).awaitTermination()
    return spark.createDataFrame([(n, round(w, 4)) for n, w in seen], "batch int, w double")
