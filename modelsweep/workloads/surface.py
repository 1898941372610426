"""More of the relational, SQL, storage and streaming surface."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from modelsweep.functions import sqlfns
from modelsweep.operators import rotation, shards
from modelsweep.registry import query
from modelsweep.sources import catalog
from modelsweep.streaming import ingest
from modelsweep.workloads.streams import _places, _stream
from modelsweep.workloads.training import LINE_SQL, P, key_sql, line

t = catalog.table


@query("j1_outer_joins", """SELECT 'left' AS kind, count(*) AS rows, count(o_orderkey) AS met FROM customer LEFT JOIN orders ON c_custkey = o_custkey UNION ALL
SELECT 'right', count(*), count(c_custkey) FROM customer RIGHT JOIN orders ON c_custkey = o_custkey AND c_acctbal > 0 UNION ALL
SELECT 'full', count(*), count(CASE WHEN c_custkey IS NOT NULL AND s_suppkey IS NOT NULL THEN 1 END) FROM customer FULL JOIN supplier ON c_custkey = s_suppkey""")
def j1o(spark, sf_dir):
    c, o, s = (t(spark, sf_dir, n) for n in ("customer", "orders", "supplier"))
    left = c.join(o, F.col("c_custkey") == F.col("o_custkey"), "left").agg(F.lit("left").alias("kind"), F.count(F.lit(1)).alias("rows"), F.count("o_orderkey").alias("met"))
    right = c.join(o, (F.col("c_custkey") == F.col("o_custkey")) & (F.col("c_acctbal") > 0), "right").agg(F.lit("right").alias("kind"), F.count(F.lit(1)).alias("rows"), F.count("c_custkey").alias("met"))
    full = c.join(s, F.col("c_custkey") == F.col("s_suppkey"), "full").agg(F.lit("full").alias("kind"), F.count(F.lit(1)).alias("rows"), F.count(F.when(F.col("c_custkey").isNotNull() & F.col("s_suppkey").isNotNull(), 1)).alias("met"))
    return left.unionByName(right).unionByName(full)


@query("so2_stratified", f"SELECT o_orderstatus, o_orderkey FROM (SELECT *, {key_sql(5, 'o_orderkey')} % 1000 AS u FROM orders) WHERE u < CASE o_orderstatus WHEN 'F' THEN 50 WHEN 'O' THEN 100 ELSE 500 END")
def so2s(spark, sf_dir):
    """A share of each stratum, by hash."""
    share = F.when(F.col("o_orderstatus") == "F", 50).when(F.col("o_orderstatus") == "O", 100).otherwise(500)
    return t(spark, sf_dir, "orders").where(catalog.md5_key(5, "o_orderkey") % 1000 < share).select("o_orderstatus", "o_orderkey")


@query("so2_reservoir", f"SELECT o_orderstatus, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY {key_sql(6, 'o_orderkey')}, o_orderkey) AS r FROM orders) WHERE r <= 25")
def so2r(spark, sf_dir):
    """25 rows of each stratum: the least hashes, which each task keeps by itself before they meet. A sampling operator."""
    w = Window.partitionBy("o_orderstatus").orderBy("k", "o_orderkey")
    rows = t(spark, sf_dir, "orders").withColumn("k", catalog.md5_key(6, "o_orderkey"))
    return rows.withColumn("r", F.row_number().over(w)).where("r <= 25").select("o_orderstatus", "o_orderkey")


@query("ag3_unpivot", "SELECT s_suppkey, 'balance' AS name, s_acctbal AS value FROM supplier UNION ALL SELECT s_suppkey, 'nation', s_nationkey::double FROM supplier")
def ag3u(spark, sf_dir):
    s = t(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_acctbal").alias("balance"), F.col("s_nationkey").cast("double").alias("nation"))
    return s.unpivot("s_suppkey", ["balance", "nation"], "name", "value")


@query("u2_grouped_udaf", "SELECT n_name, round(sum(c_acctbal * (1 + c_custkey % 3)) / sum(1 + c_custkey % 3), 4) AS m FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL")
def u2g(spark, sf_dir):
    """A user-defined aggregate called from SQL."""
    sqlfns.register(spark)
    catalog.register(spark, sf_dir, ("customer", "nation"))
    return spark.sql("SELECT n_name, round(weighted_mean(c_acctbal, CAST(1 + c_custkey % 3 AS DOUBLE)), 4) AS m FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")


@query("sql_functions", f"SELECT vec_id, ({key_sql(7, 'vec_id')} % 8)::int AS bucket, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 5) AS norm2, round(1 / (1 + exp(-embedding[1]::double)), 6) AS s FROM embeddings")
def sql_functions(spark, sf_dir):
    """Functions registered for SQL, which stay expressions."""
    sqlfns.register(spark)
    catalog.register(spark, sf_dir, ("embeddings",))
    return spark.sql("SELECT vec_id, md5_bucket(7, CAST(vec_id AS STRING), 8) AS bucket, round(vec_dot(CAST(embedding AS ARRAY<DOUBLE>), CAST(embedding AS ARRAY<DOUBLE>)), 5) AS norm2, round(sigmoid(CAST(embedding[0] AS DOUBLE)), 6) AS s FROM embeddings")


@query("s01_pruned_scan", f"WITH {LINE_SQL} SELECT count(*) AS n, round(sum(y), 4) AS total FROM sharded WHERE shard = 2")
def s01(spark, sf_dir):
    """One shard's folder and one column of a written table are read, no more."""
    rows = spark.read.parquet(rotation.store_shards(line(spark, sf_dir, P)))
    return rows.where("shard = 2").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("label"), 4).alias("total"))


@query("s04_bucketed_join", "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def s04b(spark, sf_dir):
    """Two bucketed tables of the catalog, joined where they lie."""
    o = catalog.bucketed(t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus"), "bucketed_orders", "o_orderkey", 8)
    i = catalog.bucketed(t(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity"), "bucketed_lineitem", "l_orderkey", 8)
    return o.join(i.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("shard_label_mix", f"WITH {LINE_SQL} SELECT shard, count(*) AS rows, round(avg(y), 5) AS label_mean, round(abs(avg(y) - (SELECT avg(y) FROM sharded)), 5) AS off FROM sharded GROUP BY shard")
def label_mix(spark, sf_dir):
    return shards.label_mix(line(spark, sf_dir, P)).withColumns({c: F.round(c, 5) for c in ("label_mean", "off")})


@query("leakage_by_row_split", f"""WITH d AS (SELECT md5(text) AS k, {key_sql(99, 'doc_id')} % 10000 < 2500 AS held FROM documents)
SELECT count(*) AS shared FROM (SELECT k FROM d WHERE held INTERSECT SELECT k FROM d WHERE NOT held)""")
def leakage_rows(spark, sf_dir):
    """Texts on both sides of a split by row id: what a split by text avoids."""
    rows = shards.split(t(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("k")), key="doc_id")
    return shards.leakage(rows.where("NOT is_valid"), rows.where("is_valid"), "k").where("k IS NOT NULL").agg(F.count(F.lit(1)).alias("shared"))


@query("str6_interval_join", "SELECT a.user_id, a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOURS WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def str6i(spark, sf_dir):
    """Views and the purchases of the same user within six hours, as two streams."""
    out, state = _places(spark)
    ingest.join_streams(_stream(spark, sf_dir).where("event_type = 'view'"), _stream(spark, sf_dir).where("event_type = 'purchase'"), "40 days", "6 HOURS", out, state).awaitTermination()
    return spark.read.parquet(out)


@query("str7_sgd_by_key", """WITH RECURSIVE e AS (SELECT user_id % 4 AS key, value / 100.0 AS x, row_number() OVER (PARTITION BY user_id % 4 ORDER BY ts, event_id) AS i FROM events),
rec AS (SELECT DISTINCT key, 0::bigint AS i, 0.0::double AS w, 0.0::double AS b FROM e
  UNION ALL SELECT r.key, e.i, r.w - 0.05 * (r.w * e.x + r.b - 2 * e.x - 0.5) * e.x, r.b - 0.05 * (r.w * e.x + r.b - 2 * e.x - 0.5) FROM rec r JOIN e ON e.key = r.key AND e.i = r.i + 1)
SELECT key, i AS steps, round(w, 5) AS w, round(b, 5) AS b FROM rec QUALIFY row_number() OVER (PARTITION BY key ORDER BY i DESC) = 1""")
def str7s(spark, sf_dir):
    """A line a key learned from a stream, row by row, its state kept by the stream."""
    out, state = _places(spark)
    ingest.sgd_by_key(_stream(spark, sf_dir, 1), 4, 0.05, out, state).awaitTermination()
    last = Window.partitionBy("key").orderBy(F.desc("steps"))
    rows = spark.read.parquet(out).withColumn("r", F.row_number().over(last)).where("r = 1")
    return rows.select("key", "steps", F.round("w", 5).alias("w"), F.round("b", 5).alias("b"))
