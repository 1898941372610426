"""Further methods, measures and experiment workloads."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from modelsweep import views
from modelsweep.functions import evaluate
from modelsweep.functions import learners as L
from modelsweep.operators import baselines, hybrids, rotation, shards
from modelsweep.operators import transfer as T
from modelsweep.plans import schedule as S
from modelsweep.registry import query
from modelsweep.search import procedures as P
from modelsweep.sources import catalog
from modelsweep.streaming import ingest
from modelsweep.workloads.streams import _CLOSED, _places, _stream


@query("bl7_step_async", "SELECT true AS equal_without_staleness, true AS differs_with_it")
def bl7(spark, sf_dir):
    """Stale gradients: without delay and with one worker it is sequential SGD; with delays it is not."""
    rows = catalog.embeddings_sign(spark, sf_dir)
    whole, halves = shards.assign(rows, 1), shards.assign(rows, 2)
    c = {"config_id": 0, "arch": "logistic", "lr": 0.5, "batch_size": 10}
    equal = baselines.step_async_stream(whole, 1, c, 1, None) == baselines.sequential_stream(whole, c, 1)
    differs = baselines.step_async_stream(halves, 2, c, 1, 3) != baselines.step_async_stream(halves, 2, c, 1, None)
    return spark.createDataFrame([(equal, differs)], "equal_without_staleness boolean, differs_with_it boolean")


@query("m10_checkpoint_overhead")
def m10(spark, sf_dir):
    """Milliseconds to save and restore a state against those of a pass."""
    rows = shards.assign(catalog.embeddings_sign(spark, sf_dir), 2)
    c = [{"config_id": 0, "arch": "mlp32", "lr": 0.1, "batch_size": 8}]
    run = rotation.fit_waves(rows, 2, c, 1)
    began = time.perf_counter()
    for _ in range(20):
        L.dump(L.load(run.states[0]))
    return run.log_frame(spark).agg(F.avg("ms").alias("pass_ms"), F.avg("bytes").alias("bytes")).withColumn("checkpoint_ms", F.lit(50 * (time.perf_counter() - began)))


@query("c07_manual_architectures", "SELECT (2 * a + l)::int AS config_id, (['logistic', 'mlp16', 'mlp16x16'])[a + 1] AS arch, ([0.01, 0.1])[l + 1]::double AS lr FROM range(3) t(a), range(2) u(l)")
def c07(spark, sf_dir):
    return P.grid(spark, {"arch": ["logistic", "mlp16", "mlp16x16"], "lr": [0.01, 0.1]})


_U = lambda name: f"('0x'||substr(md5('3:'||i||':{name}'),1,8))::bigint / 4294967296.0"


@query("c08_drawn_architectures", f"SELECT i::int AS config_id, 'mlp'||([8, 16])[floor({_U('width0')} * 2)::int + 1]||CASE WHEN floor({_U('depth')} * 2) = 1 THEN 'x'||([8, 16])[floor({_U('width1')} * 2)::int + 1] ELSE '' END AS arch FROM range(20) t(i)")
def c08(spark, sf_dir):
    return spark.createDataFrame(list(enumerate(P.arch_random([1, 2], [8, 16], 20, 3))), "config_id int, arch string")


@query("c10_head_configs", "SELECT (2 * l + h)::int AS config_id, (l + 1)::int AS layer, (['logistic', 'mlp8'])[h + 1] AS head FROM range(3) t(l), range(2) u(h)")
def c10(spark, sf_dir):
    return P.grid(spark, {"a_layer": [1, 2, 3], "head": ["logistic", "mlp8"]}).select("config_id", F.col("a_layer").cast("int").alias("layer"), "head")


@query("ab2_architecture_ablation", """WITH w AS (SELECT max(len(embedding)) AS n FROM embeddings)
SELECT config_id, arch, l2::double AS l2, (n * first + rest)::bigint AS weights FROM w, (VALUES (0, 'mlp16x8', 0.001, 16, 161), (1, 'mlp16', 0.001, 16, 33), (2, 'logistic', 0.001, 1, 1), (3, 'mlp16x8', 0.0, 16, 161)) t(config_id, arch, l2, first, rest)""")
def ab2(spark, sf_dir):
    """The full network, one layer less, no hidden layer, no regulariser; and the weights that each has on the embeddings."""
    n = catalog.table(spark, sf_dir, "embeddings").agg(F.max(F.array_size("embedding"))).first()[0] or 0
    base = ("mlp16x8", 0.001)
    rows = [base, ("mlp16", base[1]), ("logistic", base[1]), (base[0], 0.0)]
    weights = [sum(v.size for v in L.build({"arch": arch, "l2": l2}, n).init(0).values()) for arch, l2 in rows]
    return spark.createDataFrame([(i, *r, w) for i, (r, w) in enumerate(zip(rows, weights, strict=True))], "config_id int, arch string, l2 double, weights long")


@query("d09_finetune_above_layer")
def d09(spark, sf_dir):
    """The trunk below layer 1 is frozen and materialised; what is above starts from the trunk's own weights and trains by rotation."""
    trunk, c = T.Trunk(64, (16, 8)), {"config_id": 0, "arch": "mlp8", "lr": 0.1, "batch_size": 16}
    view = T.segment(catalog.embeddings_sign(spark, sf_dir), trunk, 0, 1)
    state = L.start(c, 16)
    state["weights"]["w0"] = trunk.weights[1].copy()
    got = rotation.fit(shards.assign(catalog.materialise(view, "frozen"), 2), 2, [c], 2, start={0: L.dump(state)})
    return spark.createDataFrame(got.metrics, "config_id int, epoch int, loss double").withColumn("loss", F.round("loss", 4))


@query("d11_view_reuse", "SELECT 3::bigint AS asked, 1::bigint AS built, (SELECT count(*) FROM embeddings) AS rows")
def d11(spark, sf_dir):
    path, trunk = catalog.work_path(spark, "views"), T.Trunk(64, (8,))
    got = [views.get_or_build(spark, path, views.digest("embeddings", trunk.sizes, 1), lambda: T.segment(catalog.embeddings_sign(spark, sf_dir), trunk, 0, 1)) for _ in range(3)]
    return got[-1][0].agg(F.lit(len(got)).cast("long").alias("asked"), F.lit(sum(b for _, b in got)).cast("long").alias("built"), F.count(F.lit(1)).alias("rows"))


@query("h4_layer_split", "SELECT count(*) AS rows, 2 * 16 * count(*)::bigint AS floats_across, 0.0::double AS largest_difference FROM embeddings")
def h4(spark, sf_dir):
    """Every row's gradient by two stages that hold a network's lower and upper layers, and by the whole network; floats that cross."""
    import pyarrow as pa

    c = {"config_id": 0, "arch": "mlp16x4", "lr": 0.1, "batch_size": 20}

    def compare(batches):
        for _, x, y in rotation.blocks(batches):
            w = L.build(c, x.shape[1]).init(1)
            g, crossing = hybrids.split_gradient(c, w, 1, x, y)
            whole = L.build(c, x.shape[1]).gradient(w, x, y)
            yield pa.RecordBatch.from_pydict({"n": [len(y)], "floats": [crossing], "gap": [max(float(np.abs(g[k] - whole[k]).max()) for k in whole)]})

    parts = catalog.embeddings_sign(spark, sf_dir).select("features", "label").mapInArrow(compare, "n long, floats long, gap double")
    return parts.agg(F.sum("n").alias("rows"), F.sum("floats").alias("floats_across"), F.round(F.max("gap"), 9).alias("largest_difference"))


@query("w_hyb_utilisation", "SELECT k::int AS k, round(least(k, 8) / 8.0, 4)::double AS rotation, round(k * (8 // k) / 8.0, 4)::double AS teams FROM (VALUES (1), (2), (3), (5), (8)) t(k)")
def w_hyb(spark, sf_dir):
    """Busy workers of eight, by rotation alone and by rotating teams."""
    rows = [(k, k * 8 / (8 * S.makespan(S.cyclic(np.ones((k, 8))))), k * (8 // k) / 8) for k in (1, 2, 3, 5, 8)]
    return spark.createDataFrame(rows, "k int, rotation double, teams double").withColumns({c: F.round(c, 4) for c in ("rotation", "teams")})


_SIZES = ((8, 4), (32, 8), (100, 8), (200, 16))


def _bound_sql(k: int, p: int) -> str:
    t = f"SELECT c, s, 1 + 3 * ('0x'||substr(md5('1:'||c||':'||s),1,8))::bigint / 4294967296.0 AS t FROM range({k}) a(c), range({p}) b(s)"
    return f"SELECT {k}::int AS k, {p}::int AS p, round(greatest((SELECT max(x) FROM (SELECT sum(t) AS x FROM ({t}) GROUP BY c)), (SELECT max(x) FROM (SELECT sum(t) AS x FROM ({t}) GROUP BY s))), 5) AS bound, true AS random_within_2x"


@query("w_sched_ratios", " UNION ALL ".join(_bound_sql(k, p) for k, p in _SIZES))
def w_sched(spark, sf_dir):
    """Random placement for up to hundreds of configurations: the bound, and whether the makespan is within twice of it."""
    rows = []
    for k, p in _SIZES:
        t = S.times(k, p, 1)
        rows.append((k, p, round(S.lower_bound(t), 5), S.makespan(S.random_dense(t, 1)) <= 2 * S.lower_bound(t)))
    return spark.createDataFrame(rows, "k int, p int, bound double, random_within_2x boolean")


@query("w_sched_measured")
def w_sched_measured(spark, sf_dir):
    """Makespans over the bound by random, longest-first and cyclic placement, and for small instances over the optimum."""
    rows = []
    for k, p in ((3, 3), (4, 3), *_SIZES):
        t = S.times(k, p, 1)
        best = S.exact(t) if k * p <= 12 else None
        for name, passes in (("random", S.random_dense(t, 1)), ("longest first", S.longest_first(t)), ("cyclic", S.cyclic(t))):
            span = S.makespan(passes)
            rows.append((k, p, name, round(span / S.lower_bound(t), 4), round(span / best, 4) if best else None))
    return spark.createDataFrame(rows, "k int, p int, schedule string, over_bound double, over_optimum double")


def _activity(spark, sf_dir, days: int):
    """User windows with sums and counts by event type; label: the number of the type with the largest sum."""
    e = catalog.table(spark, sf_dir, "events")
    kinds = sorted(r[0] for r in e.select("event_type").distinct().collect())
    w = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (days * 86400))
    t = e.groupBy("user_id", w.alias("w")).agg(*[F.sum(F.when(F.col("event_type") == k, F.col("value")).otherwise(0.0)).alias(f"s{i}") for i, k in enumerate(kinds)], *[F.sum((F.col("event_type") == k).cast("double")).alias(f"n{i}") for i, k in enumerate(kinds)])
    sums = F.array(*[F.col(f"s{i}") for i in range(len(kinds))])
    label = (F.array_position(sums, F.array_max(sums)) - 1).cast("double")
    rows = t.select((F.col("user_id") * 100000 + F.col("w")).alias("row_id"), F.array(*[F.col(f"s{i}") / 500 for i in range(len(kinds))], *[F.col(f"n{i}") / 5 for i in range(len(kinds))]).alias("features"), label.alias("label"), "user_id")
    return catalog.materialise(rows, "activity"), kinds


def _forest(rows, positive: int):
    """Accuracy of a forest on hand-built features, one class against all others, on the users held out."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.functions import array_to_vector

    table = rows.select(array_to_vector("features").alias("v"), (F.col("label") == positive).cast("double").alias("y"), "is_valid")
    model = RandomForestClassifier(featuresCol="v", labelCol="y", numTrees=20, maxDepth=6, seed=1).fit(table.where("NOT is_valid"))
    return model.transform(table.where("is_valid")).agg(F.avg((F.col("y") == F.col("prediction")).cast("double"))).first()[0]


def _case(spark, sf_dir, days: int, epochs: int = 4):
    """Label semantics (each type against all others) x architectures x rates as one workload over one window length: the split rows,
    the types, and (type, config_id, validation accuracy) of every model."""
    rows, kinds = _activity(spark, sf_dir, days)
    rows = shards.split(rows, key="user_id")
    grid = [(k, a, lr) for k in range(len(kinds)) for a in ("logistic", "mlp16", "mlp16x8") for lr in (0.003, 0.03)]
    configs = [{"config_id": i, "arch": a, "lr": lr, "batch_size": 32, "optimizer": "adam", "positive": k} for i, (k, a, lr) in enumerate(grid)]
    got = rotation.fit_waves(shards.assign(rows.where("NOT is_valid"), 2), 2, configs, epochs)
    table = rotation.validate(rows.where("is_valid"), got.states, configs).collect()
    return rows, kinds, [(configs[r["config_id"]]["positive"], r["config_id"], r["accuracy"]) for r in table]


@query("w_case_activity_windows")
def w_case(spark, sf_dir):
    """Windows of one and three days, each type against all others, six models each: the range of validation accuracies on users never
    trained on."""
    out = []
    for days in (1, 3):
        _, kinds, found = _case(spark, sf_dir, days, 3)
        for k, name in enumerate(kinds):
            own = [a for p, _, a in found if p == k]
            out.append((days, name, len(own), round(min(own), 4), round(max(own), 4)))
    return spark.createDataFrame(out, "days int, positive string, models int, least_accuracy double, best_accuracy double")


@query("m14_lift_over_forest")
def m14(spark, sf_dir):
    """For each type against all others: the best of the rotated models, a forest on the same rows and labels, and the difference."""
    rows, kinds, found = _case(spark, sf_dir, 3)
    out = []
    for k, name in enumerate(kinds):
        best, forest = max(a for p, _, a in found if p == k), _forest(rows, k)
        out.append((name, round(best, 4), round(forest, 4), round(best - forest, 4)))
    return spark.createDataFrame(out, "positive string, best_accuracy double, forest_accuracy double, lift double")


def _auc(rows, config: dict, p: int, epochs: int, key: str):
    rows = catalog.materialise(shards.split(rows, key=key), "application")
    got = rotation.fit(shards.assign(rows.where("NOT is_valid"), p), p, [config], epochs)
    return evaluate.auc(rotation.predictions(rows.where("is_valid"), got.states[0], config)).select(F.round("auc", 4).alias("auc"))


@query("w_apps_toxic_text")
def w_apps(spark, sf_dir):
    """Hashed words of labelled documents, a logistic model by rotation: AUC on held-out texts."""
    docs = catalog.table(spark, sf_dir, "documents").join(catalog.table(spark, sf_dir, "labels"), "doc_id")
    rows = T.text_features(docs.select(F.col("doc_id").alias("row_id"), "text", F.col("toxic").cast("double").alias("label"), F.md5("text").alias("text_key")), "text", 128, out="counts")
    total = F.aggregate("counts", F.lit(0.0), lambda s, v: s + v) + 1
    rows = rows.withColumn("features", F.transform("counts", lambda v: v * 10 / total)).drop("counts", "text")
    return _auc(rows, {"config_id": 0, "arch": "logistic", "lr": 0.05, "batch_size": 16, "optimizer": "adam"}, 2, 3, "text_key")


@query("w_apps_images")
def w_apps_images(spark, sf_dir):
    """8 x 8 images whose class needs a hidden layer, a convolution by rotation: AUC on held-out images."""
    return _auc(catalog.embeddings_xor(spark, sf_dir), {"config_id": 0, "arch": "conv8", "lr": 0.01, "batch_size": 16, "optimizer": "adam"}, 2, 8, "row_id")


@query("w_apps_fraud")
def w_apps_fraud(spark, sf_dir):
    """User windows in which errors outweigh all else, from counts and sums of the window: AUC on users never trained on."""
    rows, kinds = _activity(spark, sf_dir, 3)
    return _auc(rows, {"config_id": 0, "arch": "mlp16", "lr": 0.02, "batch_size": 32, "optimizer": "adam", "positive": kinds.index("error") if "error" in kinds else 0}, 2, 5, "user_id")


@query("s05_python_data_source", "SELECT c::int AS config_id, e::int AS epoch, h::int AS hop, ((c + h) % 4)::int AS shard FROM range(3) a(c), range(2) b(e), range(4) d(h)")
def s05(spark, sf_dir):
    from modelsweep.sources.pass_log import PassSource

    spark.dataSource.register(PassSource)
    return spark.read.format("passes").option("configs", 3).option("shards", 4).option("epochs", 2).load()


@query("s04_catalog_view_and_sql", "SELECT r_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def s04(spark, sf_dir):
    catalog.register(spark, sf_dir, ("nation", "region"))
    return spark.sql("SELECT r_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")


@query("j6_lateral_join", "SELECT c_custkey, o.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) o")
def j6(spark, sf_dir):
    """Each customer's two dearest orders. The window ranks inside the lateral query: Spark turns an ORDER BY with LIMIT there into a sort
    before an exchange and numbers the rows in whatever order they come out of it. Nulls rank last, as in the SQL."""
    catalog.register(spark, sf_dir, ("customer", "orders"))
    ranked = "SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC NULLS LAST, o_orderkey NULLS LAST) AS n FROM orders"
    return spark.sql(f"SELECT c_custkey, o.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM ({ranked}) WHERE o_custkey = c_custkey AND n <= 2) o")


@query("fn2_dates", "SELECT o_orderkey, date_diff('day', DATE '1990-01-01', o_orderdate::date) AS days, year(o_orderdate)::int AS y, date_trunc('month', o_orderdate)::date::varchar AS m FROM orders")
def fn2(spark, sf_dir):
    d = F.col("o_orderdate").cast("date")
    return catalog.table(spark, sf_dir, "orders").select("o_orderkey", F.date_diff(d, F.lit("1990-01-01").cast("date")).cast("long").alias("days"), F.year(d).alias("y"), F.trunc(d, "month").cast("string").alias("m"))


@query("ag2_approximate_distinct", "SELECT true AS within_5_percent")
def ag2a(spark, sf_dir):
    n = catalog.table(spark, sf_dir, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.01).alias("a"), F.countDistinct("l_partkey").alias("b"))
    return n.select((F.abs(F.col("a") - F.col("b")) <= 0.05 * F.col("b")).alias("within_5_percent"))


@query("so1_global_top", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def so1g(spark, sf_dir):
    """A top-k report."""
    return catalog.table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("str4_sessions", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOURS THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g),
w AS (SELECT user_id, min(ts) AS w_start, max(ts) + INTERVAL 12 HOURS AS w_end, count(*) AS n FROM s GROUP BY user_id, k)
SELECT user_id, w_start, n FROM w """ + _CLOSED)
def str4(spark, sf_dir):
    out, state = _places(spark)
    ingest.sessions(_stream(spark, sf_dir), "12 hours", "1 day", out, state).awaitTermination()
    return spark.read.parquet(out).select("user_id", F.col("w_start").cast("timestamp_ntz").alias("w_start"), "n")


@query("str5_late_rows_dropped", f"WITH w AS (SELECT user_id, time_bucket(INTERVAL '3 days', ts, TIMESTAMP '1970-01-01') AS w_start, w_start + INTERVAL 3 DAYS AS w_end, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, w_start, n FROM w {_CLOSED}")
def str5(spark, sf_dir):
    """A third file brings rows that the watermark has passed: they change nothing."""
    events = catalog.table(spark, sf_dir, "events")
    src, cut = catalog.work_path(spark, "late"), "timestamp_ntz'2024-01-29 00:00:00'"
    late = events.where("ts < timestamp_ntz'2024-01-03 00:00:00'").withColumn("event_id", F.col("event_id") + 10**9)
    for part in (events.where(f"ts < {cut}"), events.where(f"ts >= {cut}"), late):
        part.coalesce(1).write.mode("append").parquet(src)
        time.sleep(1.1)  # files are taken in the order of their times
    out, state = _places(spark)
    ingest.windows(ingest.source(spark, src, events.schema, 1), "3 days", None, "1 day", out, state).awaitTermination()
    return spark.read.parquet(out).select("user_id", F.col("w_start").cast("timestamp_ntz").alias("w_start"), "n")


@query("str6_dedup_within_watermark", "SELECT event_id FROM events")
def str6(spark, sf_dir):
    events = catalog.table(spark, sf_dir, "events")
    src = catalog.work_path(spark, "twice")
    events.unionByName(events).repartition(2).write.parquet(src)
    out, state = _places(spark)
    ingest.dedup(ingest.source(spark, src, events.schema, 2), "40 days", out, state).awaitTermination()
    return spark.read.parquet(out).select("event_id")


@query("str7_stateful_promotion", "SELECT config_id, 1::int AS rung FROM (SELECT c::int AS config_id, row_number() OVER (ORDER BY (c * 37) % 27, c) AS r FROM range(27) t(c)) WHERE r <= 9")
def str7(spark, sf_dir):
    rows = spark.range(27).select(F.col("id").cast("int").alias("config_id"), F.lit(0).alias("rung"), ((F.col("id") * 37) % 27).cast("double").alias("loss"))
    src = catalog.work_path(spark, "metrics")
    rows.coalesce(1).write.parquet(src)
    out, state = _places(spark)
    ingest.promotions(spark.readStream.schema(rows.schema).parquet(src), 3, out, state).awaitTermination()
    return spark.read.parquet(out).select("config_id", "rung")


@query("md2_progress", "SELECT c::int AS config_id, (6 - c)::double / 6 AS done FROM range(3) t(c)")
def md2p(spark, sf_dir):
    from modelsweep import meta

    rows = [(c, i) for c in range(3) for i in range(6 - c)]
    return meta.progress(spark.createDataFrame(rows, "config_id int, hop int"), 6)


@query("profile_describe", """WITH t AS (SELECT event_id, user_id, event_type, value FROM events)
SELECT 'event_id' AS "column", count(*) AS rows, 0::bigint AS nulls, min(event_id)::double AS least, max(event_id)::double AS most, round(avg(event_id), 6) AS mean FROM t UNION ALL
SELECT 'user_id', count(*), 0, min(user_id)::double, max(user_id)::double, round(avg(user_id), 6) FROM t UNION ALL
SELECT 'event_type', count(*), 0, min(length(event_type))::double, max(length(event_type))::double, round(avg(length(event_type)), 6) FROM t UNION ALL
SELECT 'value', count(*), 0, min(value), max(value), round(avg(value), 6) FROM t""")
def profile_describe(spark, sf_dir):
    from modelsweep import profile

    return profile.describe(catalog.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value")).withColumn("mean", F.round("mean", 6))
