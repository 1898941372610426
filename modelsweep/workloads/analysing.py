"""Groups, windows, neighbours, ablations and explanations on the given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from modelsweep.operators import analysis as A
from modelsweep.operators.transfer import arithmetic_weight
from modelsweep.registry import query
from modelsweep.sources import catalog

STAR_SQL = """star AS (SELECT r_name, n_name, c_mktsegment, l_discount * 10 AS x, (1 + n_nationkey / 10.0) * l_discount * 10 + 3 AS y
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""
_SLOPE = "round(regr_slope(y, x), 4) AS slope, round(regr_intercept(y, x), 4) AS intercept"


def star(spark, sf_dir):
    """lineitem with its customer's nation, region and segment; the slope of y on x is planted by nation."""
    t = lambda n: catalog.table(spark, sf_dir, n)
    joined = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    x = F.col("l_discount") * 10
    return joined.select("r_name", "n_name", "c_mktsegment", x.alias("x"), ((1 + F.col("n_nationkey") / 10) * x + 3).alias("y"))


@query("g01_groups_independent", f"WITH {STAR_SQL} SELECT r_name, count(*) AS n, {_SLOPE} FROM star GROUP BY r_name")
def g01(spark, sf_dir):
    return A.fit_groups_independent(star(spark, sf_dir), ["r_name"], "x", "y")


@query("g02_groups_shared_scan", f"WITH {STAR_SQL} SELECT r_name, c_mktsegment, count(*) AS n, {_SLOPE} FROM star GROUP BY ALL")
def g02(spark, sf_dir):
    return A.fit_groups(star(spark, sf_dir), ["r_name", "c_mktsegment"], "x", "y")


@query("g03_hierarchical_fit", f"WITH {STAR_SQL} SELECT r_name, n_name, grouping(r_name, n_name)::int AS level, count(*) AS n, {_SLOPE} FROM star GROUP BY ROLLUP (r_name, n_name)")
def g03(spark, sf_dir):
    return A.fit_hierarchy(star(spark, sf_dir), ["r_name", "n_name"], "x", "y")


@query("g04_small_group_fallback", f"""WITH {STAR_SQL}, leaf AS (SELECT r_name, n_name, count(*) AS n, round(regr_slope(y, x), 4) AS slope FROM star GROUP BY ALL),
top AS (SELECT r_name, round(regr_slope(y, x), 4) AS parent FROM star GROUP BY ALL)
SELECT r_name, n_name, n, CASE WHEN n < 2400 THEN parent ELSE slope END AS effective FROM leaf JOIN top USING (r_name)""")
def g04(spark, sf_dir):
    return A.fallback(A.fit_hierarchy(star(spark, sf_dir), ["r_name", "n_name"], "x", "y"), ["r_name", "n_name"], 2400)


@query("x06_leave_group_out", f"WITH {STAR_SQL} SELECT g.r_name, (SELECT count(*) FROM star s WHERE s.r_name <> g.r_name) AS n, (SELECT round(regr_slope(y, x), 4) FROM star s WHERE s.r_name <> g.r_name) AS slope, (SELECT round(regr_intercept(y, x), 4) FROM star s WHERE s.r_name <> g.r_name) AS intercept FROM (SELECT DISTINCT r_name FROM star) g")
def x06(spark, sf_dir):
    return A.leave_group_out(star(spark, sf_dir), "r_name", "x", "y")


@query("w01_windows_tumbling", "SELECT user_id, time_bucket(INTERVAL '3 days', ts, TIMESTAMP '1970-01-01') AS w_start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def w01(spark, sf_dir):
    return A.chunk(catalog.table(spark, sf_dir, "events"), "3 days").withColumn("w_start", F.col("w_start").cast("timestamp_ntz"))


@query("w01_windows_sliding", "SELECT user_id, b - INTERVAL 1 DAY * k AS w_start, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT *, time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') AS b FROM events), range(3) t(k) GROUP BY ALL")
def w01s(spark, sf_dir):
    return A.chunk(catalog.table(spark, sf_dir, "events"), "3 days", "1 day").withColumn("w_start", F.col("w_start").cast("timestamp_ntz"))


@query("w02_many_lengths_one_scan", "SELECT m::int AS days, user_id, (floor(epoch(ts) / 86400 / m) * m)::bigint AS start_day, count(*) AS n, round(sum(value), 4) AS total FROM events, (VALUES (1), (3)) t(m) GROUP BY ALL")
def w02(spark, sf_dir):
    return A.chunk_many(catalog.table(spark, sf_dir, "events"), 1, [1, 3])


@query("w03_relabel", "SELECT event_type, (event_type = 'error')::int AS binary, count(*) AS n FROM events GROUP BY ALL")
def w03(spark, sf_dir):
    return A.relabel(catalog.table(spark, sf_dir, "events"), "event_type", "error").groupBy("event_type", "binary").agg(F.count(F.lit(1)).alias("n"))


_EDGES = "edges AS (SELECT DISTINCT l_partkey AS src, l_suppkey AS dst FROM lineitem), h1 AS (SELECT src AS node, avg(s_acctbal) AS value FROM edges JOIN supplier ON dst = s_suppkey GROUP BY src)"


def _graph(spark, sf_dir):
    edges = catalog.table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), F.col("l_suppkey").alias("dst")).distinct()
    return edges, catalog.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("node"), F.col("s_acctbal").alias("value"))


@query("n01_neighbours", f"WITH {_EDGES} SELECT node, round(value, 8) AS value FROM h1")
def n01(spark, sf_dir):
    return A.neighbour_mean(*_graph(spark, sf_dir)).withColumn("value", F.round("value", 8))


@query("n01_neighbour_aggregates", f"WITH {_EDGES} SELECT src AS node, round(avg(s_acctbal), 6) AS mean, round(sum(s_acctbal), 6) AS sum, max(s_acctbal) AS max, count(*) AS count FROM edges JOIN supplier ON dst = s_suppkey GROUP BY src")
def n01a(spark, sf_dir):
    return A.neighbours(*_graph(spark, sf_dir), ["mean", "sum", "max", "count"]).withColumns({c: F.round(c, 6) for c in ("mean", "sum")})


@query("n02_two_hops_staged", f"WITH {_EDGES} SELECT dst AS node, round(avg(value), 8) AS value FROM edges JOIN h1 ON src = node GROUP BY dst")
def n02(spark, sf_dir):
    edges, features = _graph(spark, sf_dir)
    first = catalog.materialise(A.neighbour_mean(edges, features), "hop-1")
    return A.neighbour_mean(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), first).withColumn("value", F.round("value", 8))


@query("n03_sample_neighbours", f"WITH {_EDGES} SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY md5(src||':'||dst), dst) AS r FROM edges) WHERE r <= 3")
def n03(spark, sf_dir):
    return A.sample_neighbours(_graph(spark, sf_dir)[0], 3)


@query("ab1_feature_configs", "WITH w AS (SELECT max(len(embedding)) AS n FROM embeddings) SELECT c::int AS config_id, (n - (c > 0)::int)::int AS features FROM (SELECT n, unnest(range(n + 1)) AS c FROM w)")
def ab1(spark, sf_dir):
    """The features of the embeddings: all of them, and all but each."""
    n = catalog.table(spark, sf_dir, "embeddings").agg(F.max(F.array_size("embedding"))).first()[0] or 0
    return spark.createDataFrame([(c["config_id"], len(c["mask"])) for c in A.feature_configs({"lr": 0.1}, n)], "config_id int, features int")


@query("ab3_ablation_report", "WITH m AS (SELECT (user_id % 9)::int AS config_id, sum(round(value * 100)::bigint) // count(*) / 100.0 AS loss FROM events GROUP BY ALL) SELECT config_id, round(loss - (SELECT loss FROM m WHERE config_id = 0), 6)::double AS delta, row_number() OVER (ORDER BY loss DESC, config_id)::int AS rank FROM m WHERE config_id > 0")
def ab3(spark, sf_dir):
    """Nine groups of users, whose mean value (in whole hundredths) stands for the loss; group 0 is the full model."""
    mean = F.expr("sum(CAST(round(value * 100) AS BIGINT)) div count(*)")
    return A.ablation_report(catalog.table(spark, sf_dir, "events").groupBy((F.col("user_id") % 9).cast("int").alias("config_id")).agg((mean / F.lit(100.0)).alias("loss")))


@query("w_abl_quality")
def w_abl(spark, sf_dir):
    """Which text-shape feature matters for quality: nine configurations in one rotation, and the report."""
    from modelsweep.operators import rotation, shards

    rows = shards.split(catalog.document_shape(spark, sf_dir), key="text_key")
    configs = [c | {"batch_size": 16} for c in A.feature_configs({"arch": "logistic", "lr": 0.05, "optimizer": "adam"}, 8)]
    got = rotation.fit_waves(shards.assign(rows.where("NOT is_valid"), 2), 2, configs, 1)
    return A.ablation_report(rotation.validate(rows.where("is_valid"), got.states, configs).select("config_id", "loss"))


W1 = np.array([[arithmetic_weight(1, i, j) for j in range(8)] for i in range(64)])
W2 = np.array([(j % 5 - 2) / 4 for j in range(8)])
_OCC = """WITH f AS (SELECT vec_id AS row_id, i, embedding[i + 1]::double AS v, (i // 32) * 2 + (i % 8) // 4 AS patch FROM embeddings, range(64) t(i)),
w AS (SELECT i, j, (((31 * i + 17 * j + 7) % 13 - 6) / 32.0) AS w FROM range(64) a(i), range(8) b(j)),
z AS (SELECT row_id, patch, j, sum(v * w) AS z FROM f JOIN w USING (i) GROUP BY ALL),
s AS (SELECT row_id, j, sum(z) AS z FROM z GROUP BY ALL),
d AS (SELECT z.row_id, z.patch::int AS patch, round(sum((greatest(s.z, 0) - greatest(s.z - z.z, 0)) * (z.j % 5 - 2) / 4.0), 5) + 0.0 AS delta FROM z JOIN s USING (row_id, j) GROUP BY ALL)"""


def _occlusion(spark, sf_dir, incremental):
    return A.occlude(catalog.embeddings_sign(spark, sf_dir), W1, W2, 8, 4, incremental).withColumn("delta", F.round("delta", 5) + 0.0)


@query("x01_occlusion_full", _OCC + " SELECT * FROM d")
def x01(spark, sf_dir):
    return _occlusion(spark, sf_dir, False)


@query("x02_occlusion_incremental", _OCC + " SELECT * FROM d")
def x02(spark, sf_dir):
    return _occlusion(spark, sf_dir, True)


@query("x04_top_patches", _OCC + " SELECT row_id, patch, delta, rank::int AS rank FROM (SELECT *, row_number() OVER (PARTITION BY row_id ORDER BY delta DESC, patch) AS rank FROM d) WHERE rank <= 2")
def x04(spark, sf_dir):
    return A.top_patches(_occlusion(spark, sf_dir, True), 2)


@query("x03_occlusion_text", """WITH w AS (SELECT conv_id * 100 + turn AS row_id, list_filter(string_split_regex(text, '\\s+'), lambda x: x <> '') AS words FROM conversations)
SELECT row_id, (g * 4)::int AS at, round(sum((('0x'||substr(md5(words[i + 1]),1,8))::bigint % 7 - 3)), 4)::double AS delta FROM (SELECT row_id, words, unnest(range(len(words))) AS i, i // 4 AS g FROM w) GROUP BY row_id, g""")
def x03(spark, sf_dir):
    t = catalog.table(spark, sf_dir, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).alias("row_id"), "text")
    weight = lambda w: (F.pmod(F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long"), F.lit(7)) - 3).cast("double")
    return A.occlude_text(t, weight, 4)


_FINE = _OCC.replace("(i // 32) * 2 + (i % 8) // 4 AS patch", "(i // 16) * 4 + (i % 8) // 2 AS patch").replace(", 5) + 0.0 AS delta", ", 9) AS delta")
_BEST = f"""WITH c AS ({_OCC.replace(", 5) + 0.0 AS delta", ", 9) AS delta")} SELECT * FROM d), f AS ({_FINE} SELECT *, (patch // 8) * 2 + (patch % 4) // 2 AS outer_patch FROM d),
best AS (SELECT row_id, patch AS outer_patch FROM c QUALIFY row_number() OVER (PARTITION BY row_id ORDER BY delta DESC, patch) = 1)"""


@query("x05_coarse_to_fine", _BEST + " SELECT row_id, patch, round(delta, 5) + 0.0 AS delta FROM f JOIN best USING (row_id, outer_patch)")
def x05(spark, sf_dir):
    """Small patches of the one best large patch of each image; no other small patch is masked."""
    return A.coarse_to_fine(catalog.embeddings_sign(spark, sf_dir), W1, W2, 8, 4, 2, 1).withColumn("delta", F.round("delta", 5) + 0.0)


@query("x05_recall", _BEST + ", top AS (SELECT row_id, patch, outer_patch FROM f QUALIFY row_number() OVER (PARTITION BY row_id ORDER BY delta DESC, patch) = 1) SELECT round(avg((top.outer_patch = best.outer_patch)::int), 4) AS recall FROM top JOIN best USING (row_id)")
def x05r(spark, sf_dir):
    """In what share of images the best small patch of all lies in the best large one."""
    rows = catalog.embeddings_sign(spark, sf_dir)
    every = A.top_patches(A.occlude(rows, W1, W2, 8, 2, True).withColumn("delta", F.round("delta", 9)), 1).select("row_id", "patch")
    found = A.coarse_to_fine(rows, W1, W2, 8, 4, 2, 1).select("row_id", "patch", F.lit(1).alias("hit"))
    return every.join(found, ["row_id", "patch"], "left").agg(F.round(F.avg(F.coalesce("hit", F.lit(0))), 4).alias("recall"))


@query("bl11_forest_baseline")
def bl11(spark, sf_dir):
    """Hand-built window features and a random forest: accuracy on held-out users."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    t = catalog.table(spark, sf_dir, "events").groupBy("user_id", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (3 * 86400)).alias("w"))
    kinds = sorted(r[0] for r in catalog.table(spark, sf_dir, "events").select("event_type").distinct().collect())
    wide = t.agg(*[F.sum(F.when(F.col("event_type") == k, F.col("value")).otherwise(0.0)).alias(f"s_{k}") for k in kinds], *[F.sum((F.col("event_type") == k).cast("int")).alias(f"n_{k}") for k in kinds])
    sums = F.array(*[F.col(f"s_{k}") for k in kinds])
    wide = wide.withColumn("label", (F.array_position(sums, F.array_max(sums)) - 1).cast("double"))
    rows = VectorAssembler(inputCols=[f"n_{k}" for k in kinds] + [f"s_{k}" for k in kinds], outputCol="v").transform(wide)
    model = RandomForestClassifier(featuresCol="v", labelCol="label", numTrees=10, seed=1).fit(rows.where("user_id % 4 <> 0"))
    return model.transform(rows.where("user_id % 4 = 0")).agg(F.count(F.lit(1)).alias("rows"), F.round(F.avg((F.col("label") == F.col("prediction")).cast("double")), 4).alias("accuracy"))
