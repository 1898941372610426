"""Rotation mixed with data parallelism, fused small models, shared statistics, models cut in two."""

from __future__ import annotations

import json
import time

import numpy as np
import pyarrow as pa
from pyspark import BarrierTaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from modelsweep.functions.learners import Weights, build, dump, load, start
from modelsweep.operators import baselines, rotation
from modelsweep.operators.exchange import Ring
from modelsweep.operators.rotation import RunResult
from modelsweep.sources import files


def team_reshard(shards: DataFrame, teams: int) -> DataFrame:
    """Neighbouring shards become a team's: team = shard div size. Rows keep their shard, so only whole shards change hands."""
    p = shards.agg(F.max("shard")).first()[0] + 1
    return shards.withColumn("team", F.expr(f"shard div {max(1, p // teams)}").cast("long"))


def team_rotation(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> RunResult:
    """For fewer configurations than shards: the tasks of a team each hold their shard and step together on a model (per-step sync
    round the team's ring); models rotate over teams. Every shard's worker is busy in every hop."""
    k = len(configs)
    placed, run = rotation.place(shards, p), rotation._Run(shards.sparkSession, configs, None)
    ids, size = sorted(run.result.configs), max(1, p // k)
    teams = -(-p // size)
    # teams beyond k (where k does not divide p) join the last one
    team_of = [min(s // size, min(teams, k) - 1) for s in range(p)]
    teams = max(team_of) + 1

    def gang(tasks: dict[int, tuple]):
        def work(batches):
            ctx = BarrierTaskContext.get()
            own = baselines._Held(batches)
            team = team_of[ctx.partitionId()]
            ring = Ring(ctx, team, ctx.partitionId())
            n_in, rows = ring.most(own.width), ring.most(own.rows)
            if team in tasks and rows:
                ident, text, ref, new = tasks[team]
                c, began = json.loads(text), time.perf_counter()
                state = load(files.get(ref)) if ref else start(c, n_in)
                learner, b = build(c, n_in), int(c["batch_size"])
                for step in range(-(-rows // b)):
                    baselines.gang_step(ring, [(learner, state, c)], [own.batch(step, b)])
                if ring.rank == 0:
                    files.put(new, dump(state))
                yield pa.RecordBatch.from_pydict({"config_id": pa.array([ident], pa.int32()), "ref": [new], "rank": [ring.rank], "shard": [ctx.partitionId()], "rows": [own.rows], "bytes": [ring.sent], "ms": [1e3 * (time.perf_counter() - began)]})
            ring.close()

        return work

    try:
        for epoch in range(epochs):
            for hop in range(max(teams, k)):
                tasks = {t: run.task(run.result.configs[c], epoch, hop) for i, c in enumerate(ids) if (t := (i + hop) % max(teams, k)) < teams}
                for r in placed.mapInArrow(gang(tasks), "config_id int, ref string, rank long, shard long, rows long, bytes long, ms double", barrier=True).collect():
                    run.result.log.append((r["config_id"], epoch, hop, r["shard"], r["rows"], 0.0, r["bytes"], r["ms"]))
                    if r["rank"] == 0:
                        run.refs[r["config_id"]] = r["ref"]
    finally:
        placed.unpersist()
    return run.result


def rotate_then_average(shards: DataFrame, p: int, configs: list[dict], epochs: int, switch_epoch: int) -> RunResult:
    """Rotation up to switch_epoch, averaging once an epoch after it."""
    first = rotation.fit_waves(shards, p, configs, switch_epoch)
    rest = baselines.epoch_average(shards, p, configs, epochs - switch_epoch, start_states=first.states)
    return RunResult(rest.states, first.log + rest.log, first.metrics + [(c, e + switch_epoch, m) for c, e, m in rest.metrics])


def fused(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> dict[int, bytes]:
    """Linear models of one batch size as one tensor, which rotates over the shards like any state: a scan updates all of them."""
    if len({int(c["batch_size"]) for c in configs}) > 1:
        raise ValueError("models of one tensor have one batch size")
    one = {"config_id": 0, "arch": "fused", "rates": [float(c["lr"]) for c in configs], "lr": 1.0, "batch_size": int(configs[0]["batch_size"])}
    states = rotation.fit(shards, p, [one], epochs).states
    if 0 not in states:
        return {}
    got = load(states[0])
    return {int(c["config_id"]): dump({"weights": {"w": got["weights"]["w"][i], "b": got["weights"]["b"][i]}, "slots": {}, "step": got["step"]}) for i, c in enumerate(configs)}


def gram_sgd(shards: DataFrame, p: int, batch: int, rates: list[float], epochs: int) -> DataFrame:
    """Least squares for many rates from one scan: sums of each batch, then steps over the sums alone."""
    spark = shards.sparkSession
    if not shards.where(F.size("features") != 1).isEmpty():
        raise ValueError("one feature only: the sums are of x and y")
    x, y = F.col("features")[0], F.col("label")
    sums = shards.groupBy("shard", F.expr(f"pos div {batch}").alias("batch")).agg(F.count(F.lit(1)).alias("n"), F.sum(x * x).alias("xx"), F.sum(x).alias("sx"), F.sum(x * y).alias("xy"), F.sum(y).alias("sy"))
    configs = spark.createDataFrame([(i, r) for i, r in enumerate(rates)], "config_id int, lr double")
    m = max(len(rates), p)
    ordered = configs.crossJoin(F.broadcast(sums)).withColumn("hop", F.pmod(F.col("shard") - F.col("config_id"), F.lit(m)))
    stats = F.array_sort(F.collect_list(F.struct("hop", "batch", "n", "xx", "sx", "xy", "sy")))  # batches, not rows
    start_at = F.struct(F.lit(0.0).alias("w"), F.lit(0.0).alias("b"))

    def step(s, r):
        w = s["w"] - F.col("lr") * (r["xx"] * s["w"] + r["sx"] * s["b"] - r["xy"]) / r["n"]
        b = s["b"] - F.col("lr") * (r["sx"] * s["w"] + r["n"] * s["b"] - r["sy"]) / r["n"]
        return F.struct(w.alias("w"), b.alias("b"))

    folded = ordered.groupBy("config_id", "lr").agg(stats.alias("steps")).withColumn("end", F.aggregate(F.flatten(F.array_repeat("steps", epochs)), start_at, step))
    return folded.select("config_id", F.round("end.w", 6).alias("w"), F.round("end.b", 6).alias("b"))


def layer_split(weights: Weights, cut: int) -> tuple[Weights, Weights]:
    """A dense network's weights below and above a cut."""
    below = {k: v for k, v in weights.items() if int(k[1:]) < cut}
    return below, {k: v for k, v in weights.items() if k not in below}


def _dense(part: Weights, x: np.ndarray, act, last: int) -> list[np.ndarray]:
    """Activations of consecutive dense layers; layer `last` stays linear."""
    acts = [x]
    for i in sorted(int(k[1:]) for k in part if k[0] == "w"):
        z = acts[-1] @ part[f"w{i}"] + part[f"b{i}"]
        acts.append(z if i == last else act(z))
    return acts


def _back(part: Weights, acts: list[np.ndarray], d: np.ndarray, slope, l2: float, down: bool) -> tuple[Weights, np.ndarray]:
    """Gradients of a stage from the gradient d at its last sums; and what it passes down, at the sums of the stage below."""
    out: Weights = {}
    layers = sorted(int(k[1:]) for k in part if k[0] == "w")
    for at in range(len(layers) - 1, -1, -1):
        i = layers[at]
        out[f"w{i}"], out[f"b{i}"] = acts[at].T @ d + l2 * part[f"w{i}"], d.sum(0)
        if at or down:
            d = (d @ part[f"w{i}"].T) * slope(acts[at])
    return out, d


def split_gradient(config: dict, weights: Weights, cut: int, x: np.ndarray, y: np.ndarray) -> tuple[Weights, int]:
    """The gradient of a one-output dense network by two stages that hold the layers below and above a cut: activations go up,
    their gradients come down. Also how many floats cross."""
    learner = build(config, x.shape[1])
    act, slope = (lambda z: np.maximum(z, 0), lambda a: a > 0) if learner.act == "relu" else (np.tanh, lambda a: 1 - a**2)
    low, high = layer_split(weights, cut)
    last = len(learner.sizes) - 2
    below = _dense(low, x, act, last)
    above = _dense(high, below[-1], act, last)
    error = (1 / (1 + np.exp(-above[-1][:, 0])) - y)[:, None] / len(y)
    g_high, down = _back(high, above, error, slope, learner.l2, True)
    g_low, _ = _back(low, below, down, slope, learner.l2, False)
    return g_low | g_high, below[-1].size + down.size


def choose(table: DataFrame) -> DataFrame:
    """Execution mode by k configurations, p shards, model bytes and memory (columns k, p, model_mb, memory_mb)."""
    return table.withColumn("mode", F.expr("CASE WHEN model_mb > memory_mb THEN 'split layers' WHEN model_mb * 8 <= memory_mb AND k >= 8 * p THEN 'fuse models' WHEN k < p THEN 'team rotation' ELSE 'rotation' END"))


