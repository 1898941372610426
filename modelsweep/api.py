"""The four-step surface: backend and store, trainer factory, data, search."""

from __future__ import annotations

import itertools
import math
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep import meta
from modelsweep.operators import baselines, hybrids, rotation, shards


@dataclass
class Backend:
    """Where unit passes run. placement: `spark` rotates over cached shards, without barriers; `waves` runs a stage a wave, for
    engines that only know barriers; `files` lets tasks read stored shards themselves; `auto` asks the mode chooser, by the numbers of
    configurations and workers and the memory of one (memory_mb), for rotation, teams or one fused tensor. Teams, tensors and files
    train what they were given at the start, without a procedure."""

    spark: SparkSession
    workers: int
    placement: str = "spark"
    memory_mb: float = 4096.0


@dataclass
class Store:
    path: str


@dataclass
class Best:
    config: dict
    payload: bytes
    leaderboard: DataFrame
    run_id: str
    run: rotation.RunResult


class Search:
    """Runs a procedure over a space by rotation. Every epoch ends with the validation of all live models, which procedures see and
    which decides: the best of the models that are alive at the end is returned, and the whole record is kept in the store.

    metric: `loss` (least wins) or `accuracy` (most wins). A model that never met a row, or whose metric is NaN, ranks last."""

    def __init__(self, backend: Backend, store: Store, factory: Callable[[dict], dict], space: dict[str, list] | list[dict], epochs: int, validation: float = 0.25, metric: str = "loss", procedure=None, split_key: str = "row_id"):
        if metric != "loss" and metric not in rotation.HIGHER:
            raise ValueError(f"no metric named {metric}")
        points = space if isinstance(space, list) else [dict(zip(sorted(space), v, strict=True)) for v in itertools.product(*(space[k] for k in sorted(space)))]
        self.configs = [factory(p) | {"config_id": i} for i, p in enumerate(points)]
        self.backend, self.store, self.epochs, self.validation, self.procedure, self.key, self.metric = backend, store, epochs, validation, procedure, split_key, metric

    def _train(self, train: DataFrame, valid: DataFrame) -> rotation.RunResult:
        p, dealt = self.backend.workers, shards.assign(train, self.backend.workers)
        if self.backend.placement == "files":
            if self.procedure:
                raise ValueError("procedures need a placement that stops at epoch ends")
            run = baselines.remote_read(dealt, p, self.configs, self.epochs)
            run.configs, run.live = {c["config_id"]: c for c in self.configs}, sorted(run.states)
            return run
        mode = self._mode(spark=train.sparkSession) if self.backend.placement == "auto" and not self.procedure else "rotation"
        if mode == "team rotation":
            run = hybrids.team_rotation(dealt, p, self.configs, self.epochs)
            run.live = sorted(run.states)
            return run
        if mode == "fuse models":
            states = hybrids.fused(dealt, p, self.configs, self.epochs)
            return rotation.RunResult(states, configs={c["config_id"]: c for c in self.configs}, live=sorted(states))
        how = {"auto": rotation.fit, "spark": rotation.fit, "waves": rotation.fit_waves}[self.backend.placement]
        return how(dealt, p, self.configs, self.epochs, procedure=self.procedure, validation=valid, metric=self.metric)

    def _mode(self, spark: SparkSession) -> str:
        """What the chooser says, where the configurations allow it."""
        table = spark.createDataFrame([(len(self.configs), self.backend.workers, 1.0, self.backend.memory_mb)], "k int, p int, model_mb double, memory_mb double")
        mode = hybrids.choose(table).first()["mode"]
        alike = all(c.get("arch", "linear") == "linear" and c.get("optimizer", "sgd") == "sgd" and not c.get("mask") and not c.get("row_filter") for c in self.configs) and len({c["batch_size"] for c in self.configs}) == 1
        return "rotation" if mode == "split layers" or (mode == "fuse models" and not alike) else mode

    def fit(self, df: DataFrame) -> Best:
        spark = self.backend.spark
        rows = shards.split(df, self.validation, key=self.key)
        valid = rows.where("is_valid")
        got = self._train(rows.where("NOT is_valid"), valid)
        alive = [c for c in got.live if c in got.states]
        scores = rotation.validate(valid, rotation.States({c: got.states.refs[c] for c in alive}) if isinstance(got.states, rotation.States) else {c: got.states[c] for c in alive}, [got.configs[c] for c in alive])
        scores = scores.withColumns({c: F.round(c, 6) for c in ("loss", "accuracy")})
        run = uuid.uuid4().hex[:8]
        if got.log:
            meta.append(spark, self.store.path, run, "passes", got.log_frame(spark))
        if got.validation:
            meta.append(spark, self.store.path, run, "epochs", spark.createDataFrame(got.validation, f"config_id int, epoch int, {self.metric} double"))
        meta.append(spark, self.store.path, run, "metrics", scores)
        meta.append(spark, self.store.path, run, "configs", spark.createDataFrame([(c, repr(sorted(v.items(), key=str))) for c, v in sorted(got.configs.items())], "config_id int, config string"))
        value = F.col(self.metric) if self.metric not in rotation.HIGHER else -F.col(self.metric)
        worst = F.lit(math.inf)
        best = scores.agg(F.min_by("config_id", F.struct(F.coalesce(F.nanvl(value, worst), worst), "config_id"))).first()[0]
        return Best(got.configs[best], got.states[best], scores, run, got)
