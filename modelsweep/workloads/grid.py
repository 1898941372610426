"""The main experiment whole, and adaptive searches that train on a table."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from modelsweep.operators import baselines, hybrids, rotation, shards
from modelsweep.registry import query
from modelsweep.search import procedures as P
from modelsweep.sources import catalog
from modelsweep.workloads.training import CONFIGS, MAIN, key_sql, line

STRATEGIES = {
    "rotation": rotation.fit,
    "rotation in waves": rotation.fit_waves,
    "task parallel replicated": baselines.task_parallel,
    "task parallel remote": baselines.remote_read,
    "epoch averaging": baselines.epoch_average,
    "step sync central": baselines.step_sync,
    "step sync ring": baselines.step_sync_ring,
}
CURVE = "strategy string, epoch int, best_loss double, mean_loss double, seconds double, bytes_moved long, bytes_stored long"


def compare(spark, train, valid, p: int, configs: list[dict], epochs: int, strategies: list[str]):
    """A row a strategy and epoch: validation losses, and by epoch the seconds, the bytes that moved and those that are stored. The data's
    bytes are those of its written shards; replication stores and moves a copy a worker, remote reads move the data for each
    configuration and epoch. Every strategy starts from the same written shards."""
    path = rotation.store_shards(shards.assign(train, p))
    data = catalog.bytes_of(spark, path)
    valid = catalog.materialise(valid, "valid")
    rows = []
    for name in strategies:
        dealt = spark.read.parquet(path)
        began = time.perf_counter()
        run = STRATEGIES[name](dealt, p, configs, epochs, validation=valid)
        seconds = (time.perf_counter() - began) / epochs
        states = sum(len(v) for v in run.states.values())
        stored = (p if name == "task parallel replicated" else 1) * data + states
        for e in range(epochs):
            moved = sum(r[6] for r in run.log if r[1] == e)
            if name == "task parallel remote":
                moved += data * len(configs)
            if name == "task parallel replicated":
                moved += p * data * (e == 0)
            losses = [v for _, at, v in run.validation if at == e]
            rows.append((name, e, min(losses), sum(losses) / len(losses), seconds, moved, stored))
    return spark.createDataFrame(rows, CURVE)


@query("w_main_grid16")
def w_main(spark, sf_dir):
    """16 configurations of two architectures over 8 shards for ten epochs, under every strategy with equal batches."""
    rows = shards.split(catalog.embeddings_xor(spark, sf_dir))
    return compare(spark, rows.where("NOT is_valid"), rows.where("is_valid"), 8, MAIN, 10, list(STRATEGIES))


#: Sequential SGD on one shard, whose loss on the held-out rows follows from their sums; a row a configuration and epoch.
def curves_sql(rates: list[float], epochs: int, batch: int, where: str = "true") -> str:
    configs = ", ".join(f"({i}, {lr})" for i, lr in enumerate(rates))
    return f"""WITH RECURSIVE
ev AS (SELECT event_id, value / 100.0 AS x, 2 * value / 100.0 + 0.5 AS y, {key_sql(99, 'event_id')} % 10000 < 2500 AS held FROM events),
ranked AS (SELECT x, y, row_number() OVER (ORDER BY {key_sql(7, 'event_id')}, event_id) - 1 AS pos FROM ev WHERE NOT held AND {where}),
b AS (SELECT pos // {batch} AS batch, count(*) AS n, sum(x*x) AS xx, sum(x) AS sx, sum(x*y) AS xy, sum(y) AS sy FROM ranked GROUP BY ALL),
v AS (SELECT count(*) AS n, sum(x*x) AS xx, sum(x) AS sx, sum(x*y) AS xy, sum(y) AS sy, sum(y*y) AS yy FROM ev WHERE held),
size AS (SELECT count(*) AS batches FROM b),
c AS (SELECT * FROM (VALUES {configs}) t(config_id, lr)),
steps AS (SELECT e.e * batches + batch + 1 AS i, b.* FROM range({epochs}) e(e), b, size),
rec AS (SELECT config_id, lr, 0::bigint AS i, 0.0::double AS w, 0.0::double AS b FROM c
  UNION ALL SELECT r.config_id, r.lr, s.i, r.w - r.lr * (s.xx * r.w + s.sx * r.b - s.xy) / s.n, r.b - r.lr * (s.sx * r.w + s.n * r.b - s.sy) / s.n FROM rec r JOIN steps s ON s.i = r.i + 1),
curve AS (SELECT config_id, (i // batches)::int AS epochs, w, rec.b AS b,
  (w * w * xx + 2 * w * rec.b * sx - 2 * w * xy + n * rec.b * rec.b - 2 * rec.b * sy + yy) / n / 2 AS loss FROM rec, size, v WHERE i > 0 AND i % batches = 0)"""


_RATES = [0.001 * 1.5**i for i in range(17)]
_LINES = [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": 500} for i, lr in enumerate(_RATES)]


def _one_shard(spark, sf_dir):
    rows = shards.split(catalog.events_line(spark, sf_dir))
    return shards.assign(rows.where("NOT is_valid"), 1), rows.where("is_valid")


@query("c04_hyperband_trains", curves_sql(_RATES, 9, 500) + """,
b2 AS (SELECT config_id FROM curve WHERE epochs = 1 AND config_id < 9 ORDER BY loss, config_id LIMIT 3),
b2top AS (SELECT config_id FROM curve SEMI JOIN b2 USING (config_id) WHERE epochs = 3 ORDER BY loss, config_id LIMIT 1),
b1top AS (SELECT config_id FROM curve WHERE epochs = 3 AND config_id BETWEEN 9 AND 13 ORDER BY loss, config_id LIMIT 1),
ran AS (SELECT config_id, CASE WHEN config_id >= 14 OR config_id IN (FROM b2top) OR config_id IN (FROM b1top) THEN 9 WHEN config_id >= 9 OR config_id IN (FROM b2) THEN 3 ELSE 1 END AS epochs FROM c)
SELECT config_id::int AS config_id, epochs::int AS epochs, round(loss, 5) AS loss FROM curve JOIN ran USING (config_id, epochs)""")
def c04t(spark, sf_dir):
    """Three brackets share one loop over a table; validation losses decide. Epochs that each configuration got, and its last loss."""
    train, valid = _one_shard(spark, sf_dir)
    run = rotation.fit(train, 1, _LINES, 9, procedure=P.Hyperband(_LINES, 9, 3), validation=valid)
    last = {c: (e + 1, v) for c, e, v in run.validation}
    return spark.createDataFrame([(c, e, v) for c, (e, v) in sorted(last.items())], "config_id int, epochs int, loss double").withColumn("loss", F.round("loss", 5))


@query("c05_asha_trains", curves_sql(_RATES, 3, 500) + """,
top AS (SELECT config_id FROM curve WHERE epochs = 1 ORDER BY loss, config_id LIMIT 5)
SELECT config_id::int AS config_id, round(loss, 5) AS loss FROM curve SEMI JOIN top USING (config_id) WHERE epochs = 3""")
def c05t(spark, sf_dir):
    """Asynchronous halving without a barrier: whatever was promoted early, the best third of all has gone on to three epochs in the end."""
    train, valid = _one_shard(spark, sf_dir)
    run = rotation.fit(train, 1, _LINES, 3, procedure=P.Asha(3, 2), validation=valid)
    first = sorted((v, c) for c, e, v in run.validation if e == 0)
    third = {c for _, c in first[: len(first) // 3]}
    return spark.createDataFrame([(c, v) for c, e, v in run.validation if e == 2 and c in third], "config_id int, loss double").withColumn("loss", F.round("loss", 5))


@query("c03_halving_trains", curves_sql(_RATES[:8], 3, 500) + """,
r1 AS (SELECT config_id FROM curve WHERE epochs = 1 ORDER BY loss, config_id LIMIT 4),
r2 AS (SELECT config_id FROM curve SEMI JOIN r1 USING (config_id) WHERE epochs = 2 ORDER BY loss, config_id LIMIT 2)
SELECT config_id::int AS config_id, epochs::int AS epochs, round(loss, 5) AS loss FROM curve WHERE epochs = 1 OR epochs = 2 AND config_id IN (FROM r1) OR epochs = 3 AND config_id IN (FROM r2)""")
def c03t(spark, sf_dir):
    """Halving on validation losses: every loss that it saw."""
    train, valid = _one_shard(spark, sf_dir)
    run = rotation.fit(train, 1, _LINES[:8], 3, procedure=P.Halving(2), validation=valid)
    return spark.createDataFrame([(c, e + 1, v) for c, e, v in run.validation], "config_id int, epochs int, loss double").withColumn("loss", F.round("loss", 5))


@query("c09_row_filters_train", " UNION ALL ".join(f"SELECT * FROM ({curves_sql([0.05], 2, 50, where)} SELECT {i}::int AS config_id, round(w, 6) AS w, round(b, 6) AS b FROM curve WHERE epochs = 2)" for i, where in enumerate(("true", "x < 0.5", "x >= 0.5"))))
def c09t(spark, sf_dir):
    """One scan trains a configuration on all rows and one on each of two subsets."""
    from modelsweep.workloads.training import flat

    base = [{"arch": "linear", "lr": 0.05, "batch_size": 50}]
    configs = P.subset_configs(base, [[0]], ["all", "features[0] < 0.5", "features[0] >= 0.5"])
    return flat(spark, rotation.fit(_one_shard(spark, sf_dir)[0], 1, configs, 2).states)


@query("c06_density_search_trains")
def c06t(spark, sf_dir):
    """Density-ratio search over rates and batch sizes: every point that was run, with its generation and validation loss."""
    rows = shards.split(catalog.embeddings_sign(spark, sf_dir))
    first = [{"config_id": i, "arch": "logistic", "lr": lr, "batch_size": b} for i, (lr, b) in enumerate([(0.001, 16), (0.01, 64), (0.1, 32), (1.0, 64)])]
    search = P.DensityRatio({"lr": ("log", 0.001, 3.0), "batch_size": ("choice", [16, 32, 64])}, 0.5, 3, 1, {"arch": "logistic"}, first, keep=1, generations=4)
    run = rotation.fit(shards.assign(rows.where("NOT is_valid"), 2), 2, first, 4, procedure=search, validation=rows.where("is_valid"))
    return spark.createDataFrame([(c, e, float(run.configs[c]["lr"]), int(run.configs[c]["batch_size"]), v) for c, e, v in run.validation], "config_id int, generation int, lr double, batch_size int, loss double")


@query("c08_evolution_trains")
def c08t(spark, sf_dir):
    """Dense architectures that survive have children with one layer changed: every one that ran, with its validation loss."""
    rows = shards.split(catalog.embeddings_xor(spark, sf_dir))
    first = [{"config_id": i, "arch": a, "lr": 0.2, "batch_size": 16} for i, a in enumerate(["mlp4", "mlp8", "mlp8x4", "mlp16"])]
    run = rotation.fit(shards.assign(rows.where("NOT is_valid"), 2), 2, first, 4, procedure=P.Evolution(first, [4, 8, 16, 32]), validation=rows.where("is_valid"))
    return spark.createDataFrame([(c, e, run.configs[c]["arch"], v) for c, e, v in run.validation], "config_id int, epoch int, arch string, loss double")


@query("bl7_parameter_server")
def bl7s(spark, sf_dir):
    """Workers of their own pace against a server: steps, mean staleness, bytes, and the line that was found."""
    from modelsweep.functions.learners import load

    payload, counts = baselines.parameter_server(line(spark, sf_dir), 4, CONFIGS[2], 2)
    w = load(payload)["weights"]
    return spark.createDataFrame([(counts["steps"], counts["stale"] / counts["steps"], counts["received"] + counts["sent"], round(float(w["w"][0]), 3), round(float(w["b"][0]), 3))], "steps long, mean_staleness double, bytes long, w double, b double")


@query("w_hyb_workers_busy", "SELECT k::int AS k, (SELECT count(*) FROM events)::bigint * 1 AS rows_a_model, 8::bigint AS shards_a_model FROM (VALUES (1), (2), (4)) t(k)")
def w_hyb_busy(spark, sf_dir):
    """Teams of eight workers for one, two and four models: rows and shards that each model met in an epoch."""
    dealt, out = line(spark, sf_dir, 8), []
    for k in (1, 2, 4):
        log = hybrids.team_rotation(dealt, 8, [{"config_id": i, "arch": "linear", "lr": 0.05, "batch_size": 250} for i in range(k)], 1).log
        out.append((k, sum(r[4] for r in log) // k, len({(r[0], r[3]) for r in log}) // k))
    return spark.createDataFrame(out, "k int, rows_a_model long, shards_a_model long")
