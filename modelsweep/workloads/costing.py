"""Costs of the strategies, closed form and observed; Pareto sets, renting, interruptions, metadata reports."""

from __future__ import annotations

from pyspark.sql import functions as F

from modelsweep import meta
from modelsweep.plans import costs, memory
from modelsweep.registry import query

_SETTINGS = [(16, 8, 10, 0.1, 900.0, 8_000_000, 200, 3.0), (2, 8, 10, 0.1, 900.0, 8_000_000, 200, 3.0), (3, 3, 1, 0.1, 9.0, 900, 100, 3.0)]
_VALUES = ", ".join(str(s) for s in _SETTINGS)
_PARTS = " UNION ALL ".join(f"SELECT k, p, e, '{n}' AS strategy, ({net})::double AS network_gb, ({disk})::double AS storage_gb, ({mem})::double AS memory_gb, ({span})::double AS makespan FROM s" for n, (net, disk, mem, span) in costs.FORMULAS.items())
COST_SQL = f"WITH s AS (SELECT *, ceil(n / (p * b)) AS batches FROM (VALUES {_VALUES}) t(k, p, e, m, d, n, b, c)), c AS ({_PARTS}) "


def settings(spark):
    return spark.createDataFrame(_SETTINGS, "k int, p int, e int, m double, d double, n long, b int, c double")


@query("m03_network_bytes", COST_SQL + "SELECT k::int AS k, p::int AS p, strategy, round(network_gb, 6) AS network_gb FROM c")
def m03(spark, sf_dir):
    return costs.predict(settings(spark)).select("k", "p", "strategy", F.round("network_gb", 6).alias("network_gb"))


@query("m04_storage", COST_SQL + "SELECT k::int AS k, strategy, storage_gb, round(storage_gb / (SELECT max(d) FROM s WHERE s.k = c.k), 4) AS copies FROM c")
def m04(spark, sf_dir):
    return costs.predict(settings(spark)).join(settings(spark).select("k", "d"), "k").select("k", "strategy", "storage_gb", F.round(F.col("storage_gb") / F.col("d"), 4).alias("copies"))


@query("m05_memory", COST_SQL + "SELECT k::int AS k, strategy, round(memory_gb, 6) AS memory_gb FROM c")
def m05(spark, sf_dir):
    return costs.predict(settings(spark)).select("k", "strategy", F.round("memory_gb", 6).alias("memory_gb"))


@query("m01_makespan", COST_SQL + "SELECT k::int AS k, p::int AS p, strategy, makespan, round(k * e / makespan, 6) AS throughput FROM c")
def m01(spark, sf_dir):
    return costs.predict(settings(spark)).select("k", "p", "strategy", "makespan", F.round("throughput", 6).alias("throughput"))


@query("m06_utilisation", "SELECT k::int AS k, round(least(k, 8) / 8.0, 6)::double AS utilisation FROM (VALUES (2), (4), (8), (16)) t(k)")
def m06(spark, sf_dir):
    rows = spark.createDataFrame([(k, 8, 1, 0.1, 1.0, 800, 10, 2.0) for k in (2, 4, 8, 16)], settings(spark).schema)
    return costs.predict(rows).where("strategy = 'rotation'").select("k", F.round("utilisation", 6).alias("utilisation"))


@query("m08_time_and_space", COST_SQL + "SELECT k::int AS k, strategy, makespan / e AS epoch_time, storage_gb FROM c WHERE k = 16")
def m08(spark, sf_dir):
    return costs.predict(settings(spark)).where("k = 16").select("k", "strategy", (F.col("makespan") / F.col("e")).alias("epoch_time"), "storage_gb")


@query("m09_batches_per_shard", "SELECT (rn * 8 // n)::int AS shard, ceil(count(*) / 32.0)::bigint AS batches FROM (SELECT row_number() OVER () - 1 AS rn, count(*) OVER () AS n FROM embeddings) GROUP BY ALL")
def m09(spark, sf_dir):
    from modelsweep.operators import shards
    from modelsweep.sources import catalog

    return shards.assign(catalog.embeddings_sign(spark, sf_dir), 8).groupBy("shard").agg(F.ceil(F.count(F.lit(1)) / 32).alias("batches"))


@query("m02_throughput", COST_SQL + "SELECT k::int AS k, strategy, round(k * e / makespan, 6) AS configs_per_pass_time FROM c")
def m02(spark, sf_dir):
    return costs.predict(settings(spark)).select("k", "strategy", F.round("throughput", 6).alias("configs_per_pass_time"))


@query("m03_observed_bytes", "SELECT 32::bigint AS passes, 60.0::double AS payloads_moved")
def m03o(spark, sf_dir):
    """Bytes that the passes of four configurations on four shards, two epochs, read from and wrote to the shared folder, in payloads: one
    written a pass, one read a pass but the first of each configuration."""
    from modelsweep.operators import rotation
    from modelsweep.workloads.training import CONFIGS, EPOCHS, P, line

    run = rotation.fit_waves(line(spark, sf_dir), P, CONFIGS, EPOCHS)
    size = len(run.states[0])
    return costs.observed_bytes(run.log_frame(spark)).select("passes", (F.col("bytes") / F.lit(size)).alias("payloads_moved"))


@query("w_comm_measured")
def w_comm_measured(spark, sf_dir):
    """Bytes that strategies moved for two configurations over four shards of one table, one epoch, as counted where they were sent,
    read or written; and how many times rotation's they are, beside the closed form's factor."""
    from modelsweep.operators import baselines, rotation
    from modelsweep.sources import catalog
    from modelsweep.workloads.training import CONFIGS, line

    path = rotation.store_shards(line(spark, sf_dir))
    data, out, steps = catalog.bytes_of(spark, path), {}, 0
    for name, how in (("rotation", rotation.fit_waves), ("epoch averaging", baselines.epoch_average), ("step sync central", baselines.step_sync), ("step sync ring", baselines.step_sync_ring)):
        run = how(spark.read.parquet(path), 4, CONFIGS[:2], 1)
        out[name] = sum(r[6] for r in run.log)
        steps = max(steps, 1 + max(r[2] for r in run.log))
    out |= {"task parallel remote": data * 2, "task parallel replicated": data * 4}
    closed = {"rotation": 1.0, "epoch averaging": 2.0, "step sync central": 2.0 * steps, "step sync ring": 1.5 * steps}
    return spark.createDataFrame([(n, v, v / out["rotation"], closed.get(n)) for n, v in out.items()], "strategy string, bytes long, times_rotation double, closed_form double")


@query("w_comm_per_step_ratio", "SELECT k::int AS k, 2.0 * ceil(n / (p * b)) AS ratio FROM (VALUES (16, 8, 8000000, 200), (4, 8, 800000, 100)) t(k, p, n, b)")
def w_comm(spark, sf_dir):
    """Per-step traffic over rotation's: twice the batches of a shard."""
    rows = spark.createDataFrame([(16, 8, 10, 0.1, 900.0, 8_000_000, 200, 3.0), (4, 8, 1, 0.5, 10.0, 800_000, 100, 2.0)], settings(spark).schema)
    c = costs.predict(rows).groupBy("k").pivot("strategy", ["rotation", "step sync central"]).agg(F.first("network_gb"))
    return c.select("k", F.round(F.col("step sync central") / F.col("rotation"), 6).alias("ratio"))


@query("m17_pareto", COST_SQL + "SELECT strategy FROM c s WHERE k = 16 AND NOT EXISTS (SELECT 1 FROM c o WHERE o.k = 16 AND o.makespan <= s.makespan AND o.network_gb <= s.network_gb AND o.storage_gb <= s.storage_gb AND (o.makespan < s.makespan OR o.network_gb < s.network_gb OR o.storage_gb < s.storage_gb))")
def m17(spark, sf_dir):
    return costs.frontier(costs.predict(settings(spark)).where("k = 16"), "strategy", ["makespan", "network_gb", "storage_gb"]).select("strategy")


_OFFERS = [("on demand", 3.0, 1000.0, 64.0), ("preemptible", 1.0, 6.0, 64.0), ("serverless", 6.0, 0.25, 10.0)]


@query("f04_renting", f"SELECT strategy, offer, mem <= cap AS fits, ceil(h / mh)::bigint AS pieces, round(h * price, 6)::double AS cost FROM (VALUES ('rotation', 10.0, 8.0), ('replicated', 10.0, 80.0)) a(strategy, h, mem), (VALUES {', '.join(map(str, _OFFERS))}) b(offer, price, mh, cap)")
def f04(spark, sf_dir):
    profile = spark.createDataFrame([("rotation", 10.0, 8.0), ("replicated", 10.0, 80.0)], "strategy string, hours double, mem_gb double")
    prices = spark.createDataFrame(_OFFERS, "offer string, price_per_hour double, max_hours double, mem_gb_cap double")
    return costs.rent(profile, prices).select("strategy", "offer", "fits", "pieces", "cost")


@query("f03_interruptions", "SELECT true AS rotation_loses_less, true AS both_at_least_the_work")
def f03(spark, sf_dir):
    one, gang = (costs.interruptions(800, 0.1, 0.02, 3, r) for r in ("pass", "epoch"))
    gang8 = costs.interruptions(800, 0.1, 0.02, 3, "epoch") if gang else gang
    return spark.createDataFrame([(one < gang8, min(one, gang8) >= 80.0 - 1e-6)], "rotation_loses_less boolean, both_at_least_the_work boolean")


@query("d05_memory_choice", "SELECT layer, CASE WHEN gb <= 10 * 0.4 THEN 'memory' WHEN gb <= 10 * 0.8 THEN 'serialized' ELSE 'disk' END AS level, greatest(1, ceil(gb / 2.0))::bigint AS partitions, CASE WHEN gb > 10 * 50 THEN 'fused' ELSE 'view' END AS plan FROM (VALUES (1, 1.5), (2, 6.0), (3, 90.0), (4, 900.0)) t(layer, gb)")
def d05(spark, sf_dir):
    sizes = spark.createDataFrame([(1, 1.5), (2, 6.0), (3, 90.0), (4, 900.0)], "layer int, gb double")
    return memory.choose(sizes, 10.0).select("layer", "level", F.col("partitions").cast("long").alias("partitions"), "plan")


@query("mm1_memory_manager", "SELECT * FROM (VALUES ('a', 'memory'), ('b', 'memory'), ('c', 'disk'), ('d', 'remote')) t(name, tier)")
def mm1(spark, sf_dir):
    return spark.createDataFrame(memory.Manager(10, 20).place([("c", 15.0, 3), ("a", 4.0, 1), ("b", 5.0, 2), ("d", 30.0, 4)]), "name string, tier string")


@query("h5_mode_chooser", "SELECT k, p, CASE WHEN m > mem THEN 'split layers' WHEN m * 8 <= mem AND k >= 8 * p THEN 'fuse models' WHEN k < p THEN 'team rotation' ELSE 'rotation' END AS mode FROM (VALUES (2, 8, 100.0, 8000.0), (16, 8, 100.0, 8000.0), (64, 8, 1.0, 8000.0), (16, 8, 9000.0, 8000.0)) t(k, p, m, mem)")
def h5(spark, sf_dir):
    from modelsweep.operators import hybrids

    t = spark.createDataFrame([(2, 8, 100.0, 8000.0), (16, 8, 100.0, 8000.0), (64, 8, 1.0, 8000.0), (16, 8, 9000.0, 8000.0)], "k int, p int, model_mb double, memory_mb double")
    return hybrids.choose(t).select("k", "p", "mode")


@query("p5_placement_compare", "SELECT * FROM (VALUES ('inside', true), ('partial', false), ('direct files', true), ('export', true)) t(mode, on_frontier)")
def p5(spark, sf_dir):
    from modelsweep.operators import placement

    return placement.compare(spark, [("inside", 300.0, 0, 1, 3), ("partial", 320.0, 0, 1, 2), ("direct files", 200.0, 0, 1, 1), ("export", 120.0, 900, 2, 0)]).select("mode", "on_frontier")


_PASSES = "passes AS (SELECT c::int AS config_id, e::int AS epoch, h::int AS hop, ((c + h) % 3)::int AS shard FROM range(3) a(c), range(2) b(e), range(3) d(h))"


def _passes(spark):
    return spark.createDataFrame([(c, e, h, (c + h) % 3) for c in range(3) for e in range(2) for h in range(3)], "config_id int, epoch int, hop int, shard int")


@query("md2_lineage", f"WITH {_PASSES} SELECT *, lag(shard) OVER (PARTITION BY config_id ORDER BY epoch, hop) AS from_shard FROM passes")
def md2(spark, sf_dir):
    return meta.lineage(_passes(spark))


@query("md2_missing_passes", f"WITH {_PASSES} SELECT config_id, epoch, shard FROM passes WHERE (config_id + hop) % 4 = 1")
def md2f(spark, sf_dir):
    return meta.failures(_passes(spark).select("config_id", "epoch", "shard"), _passes(spark).where("(config_id + hop) % 4 <> 1"))


@query("md1_tables_and_leaderboard", "SELECT 'r' || r AS run_id, c::int AS config_id, ((c * 7 + r) % 5)::double AS loss, row_number() OVER (PARTITION BY r ORDER BY (c * 7 + r) % 5, c)::int AS rank FROM range(2) a(r), range(6) b(c)")
def md1(spark, sf_dir):
    from modelsweep.sources.catalog import work_path

    path = work_path(spark, "meta")
    for r in range(2):
        meta.append(spark, path, f"r{r}", "metrics", spark.createDataFrame([(c, float((c * 7 + r) % 5)) for c in range(6)], "config_id int, loss double"))
    return meta.leaderboard(spark.read.parquet(f"{path}/metrics")).select(F.col("run_id").cast("string").alias("run_id"), "config_id", "loss", "rank")


@query("md3_export_json", f"WITH {_PASSES} SELECT '{{\"config_id\":'||config_id||',\"epoch\":'||epoch||',\"hop\":'||hop||',\"shard\":'||shard||'}}' AS line FROM passes")
def md3(spark, sf_dir):
    return meta.export_json(_passes(spark))
