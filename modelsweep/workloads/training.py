"""Training: sharding, rotation and its baselines, on planted tables."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.operators import baselines, hybrids, placement, rotation, shards
from modelsweep.plans import schedule
from modelsweep.registry import query
from modelsweep.sources import catalog

P, EPOCHS, BATCH = 4, 2, 100
RATES = [0.01, 0.05, 0.1, 0.2]
CONFIGS = [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": BATCH} for i, lr in enumerate(RATES)]


def line(spark: SparkSession, sf_dir: str, p: int = P) -> DataFrame:
    return shards.assign(catalog.events_line(spark, sf_dir), p)


def key_sql(seed: int | str, ident: str) -> str:
    return f"('0x'||substr(md5('{seed}:'||{ident}),1,8))::bigint"


LINE_SQL = f"""
ev AS (SELECT event_id, value / 100.0 AS x, 2 * value / 100.0 + 0.5 AS y FROM events),
ranked AS (SELECT *, row_number() OVER (ORDER BY {key_sql(7, 'event_id')}, event_id) - 1 AS rn, count(*) OVER () AS total FROM ev),
sharded AS (SELECT event_id, x, y, (rn * {P} // total)::int AS shard, rn - (rn * {P} // total * total + {P - 1}) // {P} AS pos FROM ranked),
batches AS (SELECT shard, pos // {BATCH} AS batch, count(*) AS n, sum(x*x) AS xx, sum(x) AS sx, sum(x*y) AS xy, sum(y) AS sy FROM sharded GROUP BY ALL)"""


def sgd_sql(order: str = f"(c.config_id + h.h) % {P}", epochs: int = EPOCHS, rates: list[float] = RATES) -> str:
    """Sequential SGD as a recursion over batch sums; order gives the shard of configuration c at hop h."""
    configs = ", ".join(f"({i}, {lr})" for i, lr in enumerate(rates))
    return f"""
WITH RECURSIVE {LINE_SQL},
c AS (SELECT * FROM (VALUES {configs}) t(config_id, lr)),
steps AS (SELECT c.config_id, c.lr, b.*, row_number() OVER (PARTITION BY c.config_id ORDER BY e.e, h.h, b.batch) AS i
  FROM c, range({epochs}) e(e), range({P}) h(h), batches b WHERE b.shard = {order}),
rec AS (SELECT config_id, 0::bigint AS i, 0.0::double AS w, 0.0::double AS b FROM c
  UNION ALL SELECT r.config_id, s.i, r.w - s.lr * (s.xx * r.w + s.sx * r.b - s.xy) / s.n, r.b - s.lr * (s.sx * r.w + s.n * r.b - s.sy) / s.n
  FROM rec r JOIN steps s ON s.config_id = r.config_id AND s.i = r.i + 1)
SELECT config_id::int AS config_id, round(w, 6) AS w, round(b, 6) AS b FROM rec WHERE i = (SELECT max(i) FROM steps)"""


def flat(spark: SparkSession, states: dict[int, bytes]) -> DataFrame:
    from modelsweep.functions.learners import load

    rows = [(c, round(float(load(p)["weights"]["w"][0]), 6), round(float(load(p)["weights"]["b"][0]), 6)) for c, p in sorted(states.items())]
    return spark.createDataFrame(rows, "config_id int, w double, b double")


@query("a01_expand_passes", "SELECT user_id::int AS config_id, e::int AS epoch, s::int AS shard FROM (SELECT DISTINCT user_id FROM events), range(3) u(e), range(8) v(s)")
def a01(spark, sf_dir):
    """A training query a user of events."""
    users = catalog.table(spark, sf_dir, "events").select(F.col("user_id").cast("int").alias("config_id")).distinct()
    return schedule.expand_passes(users, 8, 3)


@query("a05_shard_assign_exact", f"WITH {LINE_SQL} SELECT event_id AS row_id, shard, pos FROM sharded")
def a05(spark, sf_dir):
    return line(spark, sf_dir).select("row_id", "shard", "pos")


@query("a05_shard_assign_hash", f"SELECT row_id, shard, row_number() OVER (PARTITION BY shard ORDER BY k, row_id) - 1 AS pos FROM (SELECT vec_id AS row_id, {key_sql(7, 'vec_id')} AS k, ({key_sql(7, 'vec_id')} % 8)::int AS shard FROM embeddings)")
def a05h(spark, sf_dir):
    return shards.assign(catalog.embeddings_sign(spark, sf_dir), 8, balance="hash").select("row_id", "shard", "pos")


@query("a06_reshuffle", f"SELECT row_id, (rn * 4 // n)::int AS shard, rn - (rn * 4 // n * n + 3) // 4 AS pos FROM (SELECT event_id AS row_id, row_number() OVER (ORDER BY {key_sql(8, 'event_id')}, event_id) - 1 AS rn, count(*) OVER () AS n FROM events)")
def a06(spark, sf_dir):
    return shards.reshuffle(line(spark, sf_dir), P, 1).select("row_id", "shard", "pos")


@query("a07_local_order", f"WITH {LINE_SQL} SELECT event_id AS row_id, shard, row_number() OVER (PARTITION BY shard ORDER BY {key_sql(9, chr(115) + 'hard||' + chr(39) + ':' + chr(39) + '||pos')}, pos) - 1 AS pos FROM sharded")
def a07(spark, sf_dir):
    return shards.local_order(line(spark, sf_dir), 2).select("row_id", "shard", "pos")


@query("a08_rotation_waves", sgd_sql())
def a08(spark, sf_dir):
    return flat(spark, rotation.fit_waves(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("a09_rotation_async", sgd_sql())
def a09(spark, sf_dir):
    return flat(spark, rotation.fit_async(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("a10_serial_fold", sgd_sql())
def a10(spark, sf_dir):
    return flat(spark, baselines.sequential(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("bl2_task_parallel_replicated", sgd_sql())
def bl2(spark, sf_dir):
    return flat(spark, baselines.task_parallel(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("bl3_task_parallel_remote_read", sgd_sql())
def bl3(spark, sf_dir):
    return flat(spark, baselines.remote_read(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


#: The mean of sequential runs over single shards, one epoch: what averaging once gives.
AVERAGE_SQL = f"""
WITH RECURSIVE {LINE_SQL},
c AS (SELECT * FROM (VALUES {", ".join(f"({i}, {lr})" for i, lr in enumerate(RATES))}) t(config_id, lr)),
rec AS (SELECT config_id, lr, s AS shard, -1::bigint AS batch, 0.0::double AS w, 0.0::double AS b FROM c, range({P}) t(s)
  UNION ALL SELECT r.config_id, r.lr, r.shard, s.batch, r.w - r.lr * (s.xx * r.w + s.sx * r.b - s.xy) / s.n, r.b - r.lr * (s.sx * r.w + s.n * r.b - s.sy) / s.n
  FROM rec r JOIN batches s ON s.shard = r.shard AND s.batch = r.batch + 1)
SELECT config_id::int AS config_id, round(sum(w * rows) / sum(rows), 6) AS w, round(sum(b * rows) / sum(rows), 6) AS b
FROM (SELECT config_id, shard, arg_max(w, batch) AS w, arg_max(b, batch) AS b FROM rec GROUP BY ALL) JOIN (SELECT shard, count(*) AS rows FROM sharded GROUP BY ALL) USING (shard) GROUP BY config_id"""


@query("bl4_epoch_average", AVERAGE_SQL)
def bl4(spark, sf_dir):
    return flat(spark, baselines.epoch_average(line(spark, sf_dir), P, CONFIGS, 1).states)


@query("bl8_sql_average", AVERAGE_SQL)
def bl8(spark, sf_dir):
    return flat(spark, baselines.epoch_average(line(spark, sf_dir), P, CONFIGS, 1, combine=lambda p, n: baselines.sql_average(spark, p, n), in_engine=True).states)


SYNC_BATCH, SYNC_RATES = 1000, [0.05, 0.2]
SYNC = [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": SYNC_BATCH} for i, lr in enumerate(SYNC_RATES)]
#: Every step sees the union of the shards' batches of that number.
SYNC_SQL = f"""
WITH RECURSIVE {LINE_SQL},
g AS (SELECT pos // {SYNC_BATCH} AS batch, count(*) AS n, sum(x*x) AS xx, sum(x) AS sx, sum(x*y) AS xy, sum(y) AS sy FROM sharded GROUP BY ALL),
c AS (SELECT * FROM (VALUES {", ".join(f"({i}, {lr})" for i, lr in enumerate(SYNC_RATES))}) t(config_id, lr)),
rec AS (SELECT config_id, lr, -1::bigint AS batch, 0.0::double AS w, 0.0::double AS b FROM c
  UNION ALL SELECT r.config_id, r.lr, s.batch, r.w - r.lr * (s.xx * r.w + s.sx * r.b - s.xy) / s.n, r.b - r.lr * (s.sx * r.w + s.n * r.b - s.sy) / s.n
  FROM rec r JOIN g s ON s.batch = r.batch + 1)
SELECT config_id::int AS config_id, round(w, 6) AS w, round(b, 6) AS b FROM rec WHERE batch = (SELECT max(batch) FROM g)"""


@query("bl5_step_sync_central", SYNC_SQL)
def bl5(spark, sf_dir):
    return flat(spark, baselines.step_sync(line(spark, sf_dir), P, SYNC, 1).states)


@query("bl6_step_sync_ring", SYNC_SQL)
def bl6(spark, sf_dir):
    return flat(spark, baselines.step_sync_ring(line(spark, sf_dir), P, SYNC, 1).states)


@query("a11_validation", f"""
WITH w AS ({sgd_sql()}), v AS (SELECT value / 100.0 AS x, 2 * value / 100.0 + 0.5 AS y FROM events WHERE {key_sql(99, 'event_id')} % 10000 < 2500)
SELECT config_id, count(*) AS rows, round(avg((w.w * x + w.b - y) ** 2 / 2), 5) AS loss FROM w, v GROUP BY config_id""")
def a11(spark, sf_dir):
    rows = shards.split(catalog.events_line(spark, sf_dir)).where("is_valid")
    states = rotation.fit_waves(line(spark, sf_dir), P, CONFIGS, EPOCHS).states
    return rotation.validate(rows, states, CONFIGS).select("config_id", "rows", F.round("loss", 5).alias("loss"))


@query("a12_best_model", f"WITH w AS ({sgd_sql()}) SELECT arg_min(config_id, abs(w - 2) + abs(b - 0.5)) AS config_id FROM w")
def a12(spark, sf_dir):
    w = a08(spark, sf_dir).withColumn("metric", F.abs(F.col("w") - 2) + F.abs(F.col("b") - 0.5))
    return w.agg(F.min_by("config_id", F.struct(F.nanvl("metric", F.lit(float("inf"))), "config_id")).alias("config_id"))


NONLINEAR = [{"config_id": i, "arch": a, "lr": 0.05, "batch_size": 16, "optimizer": o, "l2": 1e-4, "seed": 3} for i, (a, o) in enumerate([("mlp16", "adam"), ("logistic", "momentum"), ("conv3", "sgd")])]


@query("a14_replay", "SELECT 3::bigint AS models, 0::bigint AS mismatches")
def a14(spark, sf_dir):
    rows = shards.assign(catalog.embeddings_sign(spark, sf_dir), 3)
    first = rotation.fit_waves(rows, 3, NONLINEAR, 1, schedule="random", seed=5)
    again = rotation.replay(rows, 3, NONLINEAR, first.log)
    digest = lambda r: spark.createDataFrame([(c, hashlib.sha256(p).hexdigest()) for c, p in r.states.items()], "config_id int, digest string")
    both = digest(first).join(digest(again).withColumnRenamed("digest", "other"), "config_id")
    return both.agg(F.count(F.lit(1)).alias("models"), F.sum((F.col("digest") != F.col("other")).cast("long")).alias("mismatches"))


@query("a16_sequential_equivalence", "SELECT 3::bigint AS models, 0::bigint AS mismatches")
def a16(spark, sf_dir):
    rows = shards.assign(catalog.embeddings_sign(spark, sf_dir), 3)
    one, two = rotation.fit_waves(rows, 3, NONLINEAR, 1), baselines.sequential(rows, 3, NONLINEAR, 1)
    pairs = [(c, hashlib.sha256(p).hexdigest() != hashlib.sha256(two.states[c]).hexdigest()) for c, p in one.states.items()]
    return spark.createDataFrame(pairs, "config_id int, differ boolean").agg(F.count(F.lit(1)).alias("models"), F.sum(F.col("differ").cast("long")).alias("mismatches"))


@query("m18_rows_times_models", f"SELECT {len(RATES) * EPOCHS} * count(*)::bigint AS row_visits, {len(RATES) * EPOCHS * P}::bigint AS passes FROM events")
def m18(spark, sf_dir):
    log = rotation.fit_waves(line(spark, sf_dir), P, CONFIGS, EPOCHS).log_frame(spark)
    return log.agg(F.sum("rows").alias("row_visits"), F.count(F.lit(1)).alias("passes"))


@query("f01_restart_failed_passes", sgd_sql())
def f01(spark, sf_dir):
    return flat(spark, rotation.fit_async(line(spark, sf_dir), P, CONFIGS, EPOCHS, failures={(0, 0, 1), (2, 1, 3)}).states)


@query("f02_elastic_pool", sgd_sql())
def f02(spark, sf_dir):
    """The pool shrinks to one worker and grows again; the models are the same."""
    return flat(spark, rotation.fit_async(line(spark, sf_dir), P, CONFIGS, EPOCHS, workers=lambda n: 1 if 4 <= n < 8 else 4).states)


@query("p1_placement_sql_udtf", sgd_sql(order="h.h", epochs=1))
def p1(spark, sf_dir):
    return placement.inside(spark, line(spark, sf_dir), CONFIGS)


@query("p2_placement_partial", sgd_sql())
def p2(spark, sf_dir):
    return flat(spark, placement.partial(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("p3_placement_direct_files", sgd_sql())
def p3(spark, sf_dir):
    return flat(spark, placement.direct_files(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("p4_placement_export", sgd_sql())
def p4(spark, sf_dir):
    return flat(spark, placement.export(line(spark, sf_dir), P, CONFIGS, EPOCHS).states)


@query("p6_pack_batches", f"WITH {LINE_SQL} SELECT shard, batch, n::int AS n, round(sx, 6) AS sx, round(sy, 6) AS sy FROM batches")
def p6(spark, sf_dir):
    packed = placement.pack_batches(line(spark, sf_dir), BATCH)
    total = lambda c: F.round(F.aggregate(F.col(c), F.lit(0.0), lambda s, v: s + v), 6)
    return packed.select("shard", "batch", F.size("y").alias("n"), total("x").alias("sx"), total("y").alias("sy"))


@query("h1_team_rotation", f"""
WITH RECURSIVE {LINE_SQL},
teams AS (SELECT shard // 2 AS team, pos // {SYNC_BATCH} AS batch, count(*) AS n, sum(x*x) AS xx, sum(x) AS sx, sum(x*y) AS xy, sum(y) AS sy FROM sharded GROUP BY ALL),
c AS (SELECT * FROM (VALUES {", ".join(f"({i}, {lr})" for i, lr in enumerate(SYNC_RATES))}) t(config_id, lr)),
steps AS (SELECT c.config_id, c.lr, t.*, row_number() OVER (PARTITION BY c.config_id ORDER BY h.h, t.batch) AS i FROM c, range(2) h(h), teams t WHERE t.team = (c.config_id + h.h) % 2),
rec AS (SELECT config_id, 0::bigint AS i, 0.0::double AS w, 0.0::double AS b FROM c
  UNION ALL SELECT r.config_id, s.i, r.w - s.lr * (s.xx * r.w + s.sx * r.b - s.xy) / s.n, r.b - s.lr * (s.sx * r.w + s.n * r.b - s.sy) / s.n
  FROM rec r JOIN steps s ON s.config_id = r.config_id AND s.i = r.i + 1)
SELECT config_id::int AS config_id, round(w, 6) AS w, round(b, 6) AS b FROM rec WHERE i = (SELECT max(i) FROM steps)""")
def h1(spark, sf_dir):
    return flat(spark, hybrids.team_rotation(line(spark, sf_dir), P, SYNC, 1).states)


@query("h2_rotate_then_average")
def h2(spark, sf_dir):
    return flat(spark, hybrids.rotate_then_average(line(spark, sf_dir), P, CONFIGS, 2, 1).states)


@query("h3_fused_models", sgd_sql(order="h.h", epochs=1))
def h3(spark, sf_dir):
    return flat(spark, hybrids.fused(line(spark, sf_dir), P, CONFIGS, 1))


@query("h6_shared_batch_statistics", sgd_sql())
def h6(spark, sf_dir):
    return hybrids.gram_sgd(line(spark, sf_dir), P, BATCH, RATES, EPOCHS)


@query("h7_team_reshard", f"WITH {LINE_SQL} SELECT (shard // 2)::bigint AS team, count(*) AS rows FROM sharded GROUP BY ALL")
def h7(spark, sf_dir):
    return hybrids.team_reshard(line(spark, sf_dir), 2).groupBy("team").agg(F.count(F.lit(1)).alias("rows"))


MAIN = [{"config_id": i, "arch": a, "lr": lr, "batch_size": b, "l2": l2, "seed": 1} for i, (a, lr, b, l2) in enumerate((a, lr, b, l2) for a in ("mlp32", "logistic") for lr in (0.05, 0.2) for b in (16, 32) for l2 in (0.0, 1e-4))]


@query("w_list_quality")
def w_list(spark, sf_dir):
    """Three rates and two batch sizes on text quality, three shards, a quarter for validation, Adam: losses and the best."""
    from modelsweep.api import Backend, Search, Store

    space = {"lr": [0.001, 0.01, 0.1], "batch_size": [32, 128]}
    best = Search(Backend(spark, 3), Store(catalog.work_path(spark, "runs")), lambda c: c | {"arch": "logistic", "optimizer": "adam"}, space, epochs=10, validation=0.25, split_key="text_key").fit(catalog.document_shape(spark, sf_dir))
    return best.leaderboard


@query("m07_convergence")
def m07(spark, sf_dir):
    """Learning curves of all five strategies over five epochs: sequential ones lead, averaging once an epoch lags."""
    from modelsweep.workloads.grid import compare

    rows = shards.split(catalog.embeddings_xor(spark, sf_dir))
    config = [{"config_id": 0, "arch": "mlp32", "lr": 0.2, "batch_size": 16, "seed": 2}]
    names = ["rotation", "task parallel replicated", "epoch averaging", "step sync central", "step sync ring"]
    return compare(spark, rows.where("NOT is_valid"), rows.where("is_valid"), 8, config, 5, names).select("strategy", "epoch", F.col("best_loss").alias("loss"))


