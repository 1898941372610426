"""The relational surface around the methods: measures, joins, aggregates, windows, sources, functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import Window

from modelsweep.functions import evaluate
from modelsweep.registry import query
from modelsweep.sources import catalog


def t(spark, sf_dir, name):
    return catalog.table(spark, sf_dir, name)


_PRED = "p AS (SELECT (l_returnflag = 'R')::int::double AS label, l_discount * 5 + 0.2 AS prediction FROM lineitem)"


def _predictions(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").select((F.col("l_returnflag") == "R").cast("double").alias("label"), (F.col("l_discount") * 5 + 0.2).alias("prediction"))


@query("m13_binary_measures", f"WITH {_PRED}, c AS (SELECT count(*) AS rows, count(*) FILTER (prediction >= 0.5 AND label = 1) AS tp, count(*) FILTER (prediction >= 0.5 AND label = 0) AS fp, count(*) FILTER (prediction < 0.5 AND label = 1) AS fn, count(*) FILTER (prediction < 0.5 AND label = 0) AS tn, round(avg(-(label * ln(prediction) + (1 - label) * ln(1 - prediction))), 6) AS log_loss FROM p) SELECT *, round((tp + tn) / rows, 6) AS accuracy, round((tp / (tp + fn) + tn / (tn + fp)) / 2, 6) AS balanced_accuracy FROM c")
def m13(spark, sf_dir):
    return evaluate.binary(_predictions(spark, sf_dir)).withColumns({c: F.round(c, 6) for c in ("log_loss", "accuracy", "balanced_accuracy")})


@query("m13_auc", f"WITH {_PRED}, g AS (SELECT prediction, sum(label) AS pos, sum(1 - label) AS neg FROM p GROUP BY ALL), r AS (SELECT *, sum(neg) OVER (ORDER BY prediction) - neg AS below FROM g) SELECT round(sum(pos * (below + neg / 2)) / (sum(pos) * sum(neg)), 6) AS auc FROM r")
def auc(spark, sf_dir):
    return evaluate.auc(_predictions(spark, sf_dir)).select(F.round("auc", 6).alias("auc"))


@query("m13_regression", "WITH p AS (SELECT l_extendedprice AS label, l_quantity * 1500 AS prediction FROM lineitem) SELECT round(avg((label - prediction) ** 2), 2) AS mse, round(1 - sum((label - prediction) ** 2) / (count(*) * var_pop(label)), 6) AS r2 FROM p")
def m13r(spark, sf_dir):
    p = t(spark, sf_dir, "lineitem").select(F.col("l_extendedprice").alias("label"), (F.col("l_quantity") * 1500).alias("prediction"))
    return evaluate.regression(p).select(F.round("mse", 2).alias("mse"), F.round("r2", 6).alias("r2"))


@query("s02_formats_round_trip", "SELECT f AS format, (SELECT count(*) FROM nation) AS n, (SELECT sum(n_nationkey) FROM nation)::bigint AS keys FROM (VALUES ('csv'), ('json'), ('orc'), ('parquet')) t(f)")
def s02(spark, sf_dir):
    nation, out = t(spark, sf_dir, "nation"), None
    for f in ("csv", "json", "orc", "parquet"):
        path = catalog.work_path(spark, f"nation-{f}")
        nation.write.format(f).save(path)
        part = spark.read.format(f).schema(nation.schema).load(path).agg(F.lit(f).alias("format"), F.count(F.lit(1)).alias("n"), F.sum("n_nationkey").alias("keys"))
        out = part if out is None else out.unionByName(part)
    return out


@query("s06_overwrite_one_partition", "SELECT 0::int AS shard, count(*) AS n FROM nation WHERE n_nationkey % 2 = 0 UNION ALL SELECT 1, 1")
def s06(spark, sf_dir):
    path = catalog.work_path(spark, "parts")
    rows = t(spark, sf_dir, "nation").select("n_nationkey", (F.col("n_nationkey") % 2).alias("shard"))
    rows.write.partitionBy("shard").parquet(path)
    rows.where("n_nationkey = 1").write.partitionBy("shard").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)
    return spark.read.parquet(path).groupBy(F.col("shard").cast("int").alias("shard")).agg(F.count(F.lit(1)).alias("n"))


@query("s07_schema_and_nulls", "SELECT count(DISTINCT (o_custkey, o_orderstatus)) AS n FROM orders WHERE o_custkey IS NOT NULL")
def s07(spark, sf_dir):
    from pyspark.sql import types as T

    rows = catalog.schema_check(t(spark, sf_dir, "orders"), T.StructType([T.StructField("o_custkey", T.LongType()), T.StructField("o_orderstatus", T.StringType())]))
    return rows.dropna().dropDuplicates().agg(F.count(F.lit(1)).alias("n"))


@query("pj1_features", "SELECT l_orderkey, l_linenumber, round((l_quantity - (SELECT avg(l_quantity) FROM lineitem)) / (SELECT stddev_pop(l_quantity) FROM lineitem), 5) AS z, (l_returnflag = 'R')::int AS is_r, floor(l_discount * 50)::bigint AS bin FROM lineitem")
def pj1(spark, sf_dir):
    rows = t(spark, sf_dir, "lineitem")
    stats = rows.agg(F.avg("l_quantity").alias("m"), F.stddev_pop("l_quantity").alias("s"))  # one row
    return rows.crossJoin(F.broadcast(stats)).select("l_orderkey", "l_linenumber", F.round((F.col("l_quantity") - F.col("m")) / F.col("s"), 5).alias("z"), (F.col("l_returnflag") == "R").cast("int").alias("is_r"), F.floor(F.col("l_discount") * 50).alias("bin"))


@query("pj2_filters", "SELECT count(*) AS n FROM part WHERE p_size BETWEEN 5 AND 25 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#23') OR p_type LIKE 'S%'")
def pj2(spark, sf_dir):
    return t(spark, sf_dir, "part").where(F.col("p_size").between(5, 25) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#23") | F.col("p_type").like("S%")).agg(F.count(F.lit(1)).alias("n"))


@query("j1_star_join", "SELECT r_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def j1(spark, sf_dir):
    j = t(spark, sf_dir, "orders").join(t(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("j2_semi_anti", "SELECT 'labelled' AS side, count(*) AS n FROM documents SEMI JOIN labels USING (doc_id) UNION ALL SELECT 'unlabelled', count(*) FROM documents ANTI JOIN labels USING (doc_id)")
def j2(spark, sf_dir):
    d, labels = t(spark, sf_dir, "documents").select("doc_id"), t(spark, sf_dir, "labels").select("doc_id")
    one = lambda how, name: d.join(labels, "doc_id", how).agg(F.lit(name).alias("side"), F.count(F.lit(1)).alias("n"))
    return one("left_semi", "labelled").unionByName(one("left_anti", "unlabelled"))


@query("j4_range_join", "SELECT i.lo::int AS day, count(*) AS n FROM events JOIN (SELECT lo, lo + 2 AS hi FROM range(0, 30, 5) t(lo)) i ON epoch(ts - TIMESTAMP '2024-01-01') / 86400 >= i.lo AND epoch(ts - TIMESTAMP '2024-01-01') / 86400 < i.hi GROUP BY ALL")
def j4(spark, sf_dir):
    """Events in intervals: an equi join on day buckets, then the exact range."""
    day = (F.unix_timestamp(F.col("ts").cast("timestamp")) + F.date_format(F.col("ts").cast("timestamp"), "SSSSSS").cast("double") / 1e6 - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 86400
    e = t(spark, sf_dir, "events").select(day.alias("d")).withColumn("bucket", F.floor("d"))
    i = spark.range(0, 30, 5).select(F.col("id").alias("lo"), (F.col("id") + 2).alias("hi")).withColumn("bucket", F.explode(F.sequence("lo", F.col("hi") - 1)))
    return e.join(F.broadcast(i), "bucket").where("d >= lo AND d < hi").groupBy(F.col("lo").cast("int").alias("day")).agg(F.count(F.lit(1)).alias("n"))


@query("j5_as_of_join", "SELECT e.event_id, c.checkpoint FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN (SELECT user_id, ts, event_id AS checkpoint FROM events WHERE event_type = 'view') c ON e.user_id = c.user_id AND e.ts >= c.ts")
def j5(spark, sf_dir):
    """For each purchase the user's latest view at or before it."""
    e = t(spark, sf_dir, "events").where("event_type IN ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") != "view").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("checkpoint", last).where("event_type = 'purchase'").select("event_id", "checkpoint")


@query("ag1_aggregates", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS price, round(corr(l_quantity, l_extendedprice), 6) AS c FROM lineitem GROUP BY ALL")
def ag1(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c"))


@query("ag2_distinct_and_quantiles", "SELECT count(DISTINCT l_partkey) AS parts, round(quantile_cont(l_extendedprice, 0.5), 4) AS median FROM lineitem")
def ag2(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"))


@query("ag3_cube", "SELECT l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::int AS g, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def ag3(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().cast("int").alias("g"), F.count(F.lit(1)).alias("n"))


@query("ag3_pivot", "SELECT c_mktsegment, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def ag3p(spark, sf_dir):
    j = t(spark, sf_dir, "orders").join(t(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return j.groupBy("c_mktsegment").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).withColumnsRenamed({"F": "f", "O": "o"})


@query("ag4_array_mean", "SELECT label, i::int AS i, round(avg(embedding[i + 1]::double), 6) AS m FROM embeddings, range(64) t(i) GROUP BY ALL")
def ag4(spark, sf_dir):
    return t(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("i", "v")).groupBy("label", "i").agg(F.round(F.avg(F.col("v").cast("double")), 6).alias("m"))


@query("wn2_analytic", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def wn2(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"))


@query("wn3_frames", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving, min(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS best FROM events")
def wn3(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.min("value").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("best"))


@query("so1_top_per_group", "SELECT c_mktsegment, c_custkey, r::int AS r FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def so1(spark, sf_dir):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return t(spark, sf_dir, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_mktsegment", "c_custkey", "r")


@query("so2_hash_sample", "SELECT count(*) AS n FROM orders WHERE ('0x'||substr(md5('3:'||o_orderkey),1,8))::bigint % 100 < 10")
def so2(spark, sf_dir):
    return t(spark, sf_dir, "orders").where(catalog.md5_key(3, "o_orderkey") % 100 < 10).agg(F.count(F.lit(1)).alias("n"))


@query("se1_set_algebra", "(SELECT n_nationkey AS k FROM nation INTERSECT SELECT c_nationkey FROM customer) EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal < 0")
def se1(spark, sf_dir):
    n, c, s = t(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k")), t(spark, sf_dir, "customer").select("c_nationkey"), t(spark, sf_dir, "supplier").where("s_acctbal < 0").select("s_nationkey")
    return n.intersect(c).exceptAll(s.distinct()).distinct()


@query("fn1_strings", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', ' ', 'g')) AS n, md5(url) AS h FROM pages")
def fn1(spark, sf_dir):
    return t(spark, sf_dir, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", " ")).cast("long").alias("n"), F.md5("url").alias("h"))


@query("fn3_vector_dot", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 5) AS norm2, round(1 / (1 + exp(-embedding[1]::double)), 6) AS s FROM embeddings")
def fn3(spark, sf_dir):
    sq = F.aggregate("embedding", F.lit(0.0), lambda s, v: s + v.cast("double") * v.cast("double"))
    return t(spark, sf_dir, "embeddings").select("vec_id", F.round(sq, 5).alias("norm2"), F.round(1 / (1 + F.exp(-F.col("embedding")[0].cast("double"))), 6).alias("s"))


@query("fn4_json", "SELECT event_id, (props->>'$.k')::int AS k FROM events")
def fn4(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("u1_model_score", "SELECT event_id, round(1.5 * value / 100 + 0.25, 6) AS score FROM events")
def u1(spark, sf_dir):
    """A payload scored inside SQL."""
    import numpy as np

    from modelsweep.functions import learners
    from modelsweep.functions.sqlfns import register

    register(spark)
    payload = learners.dump({"weights": {"w": np.array([1.5]), "b": np.array([0.25])}, "slots": {}, "step": 0})
    rows = t(spark, sf_dir, "events").withColumn("payload", F.lit(payload)).withColumn("features", F.array(F.col("value") / 100))
    return rows.select("event_id", F.round(F.expr("model_score(payload, features)"), 6).alias("score"))


@query("u2_weighted_mean_udaf", "SELECT l_returnflag, round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 2) AS m FROM lineitem GROUP BY ALL")
def u2(spark, sf_dir):
    """Weighted means by mergeable sums, which combine before the shuffle."""
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum(F.col("l_extendedprice") * F.col("l_quantity")) / F.sum("l_quantity"), 2).alias("m"))


@query("shard_balance", "WITH s AS (SELECT (rn % 8) AS shard, count(*) AS c FROM (SELECT row_number() OVER () - 1 AS rn FROM lineitem) GROUP BY ALL) SELECT max(c) AS largest, avg(c) AS mean FROM s")
def balance(spark, sf_dir):
    from modelsweep.operators import shards

    rows = t(spark, sf_dir, "lineitem").select(F.md5(F.concat_ws("|", *t(spark, sf_dir, "lineitem").columns)).alias("row_id"))
    return shards.balance(shards.assign(rows, 8)).select("largest", "mean")


@query("leakage_by_text", "WITH d AS (SELECT md5(text) AS k FROM documents) SELECT 0::bigint AS shared")
def leakage(spark, sf_dir):
    from modelsweep.operators import shards

    rows = shards.split(t(spark, sf_dir, "documents").select(F.md5("text").alias("k")), key="k")
    return shards.leakage(rows.where("NOT is_valid"), rows.where("is_valid"), "k").agg(F.count(F.lit(1)).alias("shared"))
