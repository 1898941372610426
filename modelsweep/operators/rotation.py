"""Shard rotation: shards stay in their partitions, training states travel, and every model does plain sequential SGD.

States travel by reference. A pass reads the payload that the configuration's pass before it wrote into the shared folder, streams
over its shard a block at a time, and writes the new payload under a name of its own (configuration, epoch, hop); the driver sees
names and one small row a pass, never a payload. A pass that runs twice writes the same file twice.

`fit` is the engine: no barrier inside an epoch, a job a pass over the cached partition of its shard, the next pass as soon as a
shard and a configuration are free. `fit_waves` is its synchronous variant: a wave of passes with distinct configurations and shards
is one stage over all shards, without exchange or sort.
"""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable, Iterator, Mapping
from concurrent.futures import FIRST_COMPLETED, Future, ThreadPoolExecutor, wait
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.functions.learners import Pass, build, load, meaning
from modelsweep.plans.schedule import cyclic_waves, random_waves
from modelsweep.sources import files
from modelsweep.sources.catalog import work_path

OUT = "config_id int, shard int, ref string, rows long, loss double, ms double, bytes_in long, bytes_out long"
LOG = "config_id int, epoch int, hop int, shard int, rows long, loss double, bytes long, ms double"


class States(Mapping):
    """Payloads by configuration, fetched from the shared folder when they are asked for."""

    def __init__(self, refs: dict[int, str]):
        self.refs = refs

    def __getitem__(self, config: int) -> bytes:
        return files.get(self.refs[config])

    def __iter__(self):
        return iter(self.refs)

    def __len__(self) -> int:
        return len(self.refs)


@dataclass
class RunResult:
    """What a run leaves: states (payloads, or States by reference), the log of passes, mean training losses (config, epoch, loss),
    validation losses (the same), and the configurations that were alive at the end."""

    states: Mapping[int, bytes]
    log: list[tuple] = field(default_factory=list)  # config_id, epoch, hop, shard, rows, loss, bytes read and written, ms
    metrics: list[tuple] = field(default_factory=list)
    validation: list[tuple] = field(default_factory=list)
    configs: dict[int, dict] = field(default_factory=dict)
    live: list[int] = field(default_factory=list)

    def log_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.log, LOG)

    def weights(self, spark: SparkSession) -> DataFrame:
        """config_id and the flat weights, rounded to 6 digits."""
        rows = [(c, [round(float(v), 6) for k in sorted(w, reverse=True) for v in np.ravel(w[k])]) for c, p in sorted(self.states.items()) for w in [load(p)["weights"]]]
        return spark.createDataFrame(rows, "config_id int, weights array<double>")


def arrays(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(features, labels) of a shard in pos order."""
    t = t.sort_by("pos")
    y = np.asarray(t["label"], float)
    flat = t["features"].combine_chunks()
    x = np.asarray(flat.flatten(), float).reshape(len(y), -1) if len(y) else np.zeros((0, 1))
    return x, y


def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(batch, features, labels) of the batches that have rows, in the order in which they come."""
    for b in batches:
        if b.num_rows:
            yield b, np.asarray(b.column("features").flatten(), float).reshape(b.num_rows, -1), np.asarray(b.column("label"), float)


# --- shards in place -----------------------------------------------------------------------------------------------------


def filters_of(configs: list[dict]) -> list[str]:
    """The row filters (SQL conditions) that configurations name; rows they don't select are no part of these trainings."""
    return sorted({c.get("row_filter") or "all" for c in configs} - {"all"})


def _training_columns(shards: DataFrame, filters: list[str]) -> DataFrame:
    """shard, pos, features, label, and `chosen`, whether each filter selects the row: one scan serves all filters."""
    chosen = F.array(*[F.coalesce(F.expr(f), F.lit(False)) for f in filters]) if filters else F.array().cast("array<boolean>")
    return shards.select(F.col("shard").cast("int"), F.col("pos").cast("long"), F.col("features").cast("array<double>"), F.col("label").cast("double"), chosen.alias("chosen"))


def place(shards: DataFrame, p: int, filters: list[str] | None = None) -> DataFrame:
    """The training columns of shards, one partition a shard in pos order, kept by the executors (memory, else disk)."""
    rows = _training_columns(shards, filters or [])
    if getattr(shards, "_dealt_to", None) != p:  # rows that `assign` has just dealt to p shards stay where they are
        rows = rows.repartitionById(p, F.col("shard")).sortWithinPartitions("shard", "pos")
    return rows.persist(StorageLevel.MEMORY_AND_DISK)


def store_shards(shards: DataFrame, name: str = "shards", filters: list[str] | None = None) -> str:
    """Write shards as Parquet, a folder a shard; passes read one folder each."""
    path = work_path(shards.sparkSession, name)
    _training_columns(shards, filters or []).write.partitionBy("shard").parquet(path)
    return path


# --- passes ----------------------------------------------------------------------------------------------------------------


def _passes(work: dict[int, list[tuple]], filters: list[str]):
    """A task's work. work: shard -> (config_id, config as JSON, payload's name or None, new payload's name)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        running = None
        for b, x, y in blocks(batches):
            if running is None:
                shard = b.column("shard")[0].as_py()
                began, running = time.perf_counter(), []
                for config_id, text, ref, new in work.get(shard, ()):
                    payload, config = files.get(ref) if ref else None, json.loads(text)
                    where = filters.index(config["row_filter"]) if config.get("row_filter") in filters else None
                    running.append((config_id, new, Pass(payload, config), where, len(payload or b"")))
                if not running:
                    return  # the shard rests in this wave
            if filters:
                chosen = np.asarray(b.column("chosen").flatten()).reshape(b.num_rows, -1)
            for *_, one, where, _ in running:
                if where is None:
                    one.feed(x, y)
                elif chosen[:, where].any():
                    one.feed(x[chosen[:, where]], y[chosen[:, where]])
        out = []
        for config_id, new, one, _, size in running or ():
            payload, loss, rows = one.finish()
            if payload is not None:
                files.put(new, payload)
                out.append((config_id, shard, new, rows, loss, 1e3 * (time.perf_counter() - began), size, len(payload)))
        if out:
            kinds = (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.float64(), pa.float64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=["config_id", "shard", "ref", "rows", "loss", "ms", "bytes_in", "bytes_out"])

    return run


def wave_plan(placed: DataFrame, work: dict[int, list[tuple]], filters: list[str] | None = None) -> DataFrame:
    """One wave, a stage over the placed shards: every pass's row."""
    return placed.mapInArrow(_passes(work, filters or []), OUT)


#: Bytes of payloads that a scan of the validation rows may hold for several epochs; an epoch's models are scored together in any case.
SCORED_BYTES = 1 << 25


class _Run:
    """Names of payloads, the log and the losses of a run."""

    def __init__(self, spark: SparkSession, configs: list[dict], start: Mapping[int, bytes] | None):
        self.folder, self.refs, self.noted = work_path(spark, "states"), {}, []
        self.result = RunResult(States(self.refs), configs={int(c["config_id"]): c for c in configs})
        for c, payload in (start or {}).items():
            self.refs[c] = f"{self.folder}/c{c:06d}-start.bin"
            files.put(self.refs[c], payload)

    def task(self, config: dict, epoch: int, hop: int) -> tuple:
        c = int(config["config_id"])
        return c, json.dumps(config), self.refs.get(c), f"{self.folder}/c{c:06d}-e{epoch:04d}-h{hop:05d}.bin"

    def took(self, r, epoch: int, hop: int) -> None:
        self.refs[r["config_id"]] = r["ref"]
        self.result.log.append((r["config_id"], epoch, hop, r["shard"], r["rows"], r["loss"], r["bytes_in"] + r["bytes_out"], r["ms"]))

    def means(self, epoch: int, ids: list[int]) -> dict[int, float]:
        """Mean training loss of configurations in an epoch, also noted."""
        out = {}
        for c in ids:
            own = [(r[5], r[4]) for r in self.result.log if r[0] == c and r[1] == epoch]
            out[c] = sum(a * n for a, n in own) / max(1, sum(n for _, n in own))
            self.result.metrics.append((c, epoch, out[c]))
        return out

    def validated(self, epoch: int, ids: list[int], rows: DataFrame | None, metric: str = "loss") -> dict[int, float] | None:
        if rows is None or not ids:
            return None
        table = validate(rows, States({c: self.refs[c] for c in ids if c in self.refs}), [self.result.configs[c] for c in ids])
        got = {r["config_id"]: r[metric] for r in table.collect()}
        for c in ids:
            v = got.get(c)
            got[c] = math.inf if v is None or math.isnan(v) else -v if metric in HIGHER else v
            self.result.validation.append((c, epoch, -got[c] if metric in HIGHER else got[c]))
        return got

    def note(self, epoch: int, ids: list[int]) -> None:
        """The models of an epoch's end, to be validated at the end of a run in which nothing depends on it."""
        self.noted.append((epoch, ids, {c: self.refs[c] for c in ids if c in self.refs}))

    def validated_noted(self, rows: DataFrame | None, metric: str = "loss") -> None:
        """Validate the models of all noted epochs: one scan of rows for as many epochs as SCORED_BYTES of payloads have."""
        noted, self.noted = [n for n in self.noted if n[1]], []
        if rows is None or not noted:
            return
        held = max(1, SCORED_BYTES // max(1, sum(map(files.size, noted[-1][2].values()))))
        for i in range(0, len(noted), held):
            models = [(epoch, c, refs.get(c)) for epoch, ids, refs in noted[i : i + held] for c in ids]
            table = validate(rows, States({n: ref for n, (_, _, ref) in enumerate(models) if ref}), [self.result.configs[c] | {"config_id": n} for n, (_, c, _) in enumerate(models)])
            got = {r["config_id"]: r[metric] for r in table.collect()}
            for n, (epoch, c, _) in enumerate(models):
                v = got.get(n)
                self.result.validation.append((c, epoch, v if v is not None and not math.isnan(v) else -math.inf if metric in HIGHER else math.inf))


#: Measures of which more is better.
HIGHER = ("accuracy",)


def fit_waves(shards: DataFrame, p: int, configs: list[dict], epochs: int, schedule: str = "cyclic", seed: int = 0, procedure=None, start: Mapping[int, bytes] | None = None, validation: DataFrame | None = None, metric: str = "loss") -> RunResult:
    """Train all configurations by rotation in waves. procedure(epoch, losses) may return (keep, add) at epoch ends; it sees validation
    losses where validation rows are given, else training losses."""
    filters = filters_of(configs)
    placed, run = place(shards, p, filters), _Run(shards.sparkSession, configs, start)
    live, done = {int(c["config_id"]): c for c in configs}, run.result
    try:
        for epoch in range(epochs):
            ids = sorted(live)
            waves = cyclic_waves(len(ids), p) if schedule == "cyclic" else random_waves(len(ids), p, seed + epoch)
            for hop, wave in enumerate(waves):
                work = {s: [run.task(live[ids[c]], epoch, hop)] for c, s in wave}
                for r in wave_plan(placed, work, filters).collect():
                    run.took(r, epoch, hop)
            losses = run.means(epoch, ids)
            if not procedure:
                run.note(epoch, ids)
            else:
                losses = run.validated(epoch, ids, validation, metric) or losses
                keep, add = procedure(epoch, losses)
                live = {c: live[c] for c in keep} | {int(c["config_id"]): c for c in add}
                done.configs |= live
            if not live:
                break
        run.validated_noted(validation, metric)
    finally:
        placed.unpersist()
    done.live = sorted(live)
    return done


class _Frames:
    """The written shards as one cached partition each, in pos order, so that a pass is a job over its own shard alone."""

    def __init__(self, shards: DataFrame, p: int, filters: list[str]):
        spark, path = shards.sparkSession, store_shards(shards, filters=filters)
        rows = spark.read.schema("pos long, features array<double>, label double, chosen array<boolean>, shard int").parquet(path)
        self.frames = [rows.where(F.col("shard") == s).select(F.col("shard").cast("int"), "pos", "features", "label", "chosen").coalesce(1).sortWithinPartitions("pos").persist(StorageLevel.MEMORY_AND_DISK) for s in range(p)]

    def free(self) -> None:
        for f in self.frames:
            f.unpersist()


def fit(shards: DataFrame, p: int, configs: list[dict], epochs: int, order: str = "fixed", seed: int = 0, failures: set[tuple[int, int, int]] | None = None, workers: Callable[[int], int] | None = None, procedure=None, start: Mapping[int, bytes] | None = None, validation: DataFrame | None = None, metric: str = "loss") -> RunResult:
    """Rotation without barriers inside an epoch.

    order: `fixed` visits shards in the cyclic order of the configuration, `random` draws among eligible passes. failures: passes
    (config, epoch, hop) that raise once; they are run again from the state they began with. workers: a function of the passes done
    so far that says how many may run at once, for pools that grow and shrink. procedure: as in fit_waves at epoch ends; one with a
    method `ended(config, epoch, loss)` is asked at each configuration's own end of epoch instead, without waiting for others, and
    says which configurations run on.
    """
    spark, filters = shards.sparkSession, filters_of(configs)
    frames, run = _Frames(shards, p, filters), _Run(shards.sparkSession, configs, start)
    done, broken, rng = run.result, set(failures or ()), np.random.default_rng(seed)
    live = {int(c["config_id"]): c for c in configs}
    own_pace = hasattr(procedure, "ended")

    def one(task: tuple, shard: int, fail: bool):
        work, inner = {shard: [task]}, _passes({shard: [task]}, filters)

        def planned(batches):
            if fail:
                raise RuntimeError("planned failure")
            yield from inner(batches)

        return frames.frames[shard].mapInArrow(planned if fail else _passes(work, filters), OUT).collect()

    def visits(ids: list[int], c: int) -> list[int]:
        m, i = max(len(ids), p), ids.index(c)
        return [(i + h) % m for h in range(m) if (i + h) % m < p]

    epoch_of, everyone = dict.fromkeys(live, 0), sorted(live)
    left = {c: visits(everyone, c) for c in live}
    idle, free, hops = set(live), set(range(p)), dict.fromkeys(live, 0)
    running: dict[Future, tuple] = {}
    pool = ThreadPoolExecutor(max_workers=p)
    try:
        while True:
            ready = [(c, s) for c in sorted(idle) if c in live for s in (left[c][:1] if order == "fixed" else left[c]) if s in free]
            if order == "random":
                rng.shuffle(ready)
            room = workers(len(done.log)) if workers else p
            for c, s in ready:
                if c in idle and s in free and len(running) < max(1, room):
                    idle.discard(c)
                    free.discard(s)
                    e, h = epoch_of[c], hops[c]
                    f = pool.submit(inheritable_thread_target(spark)(one), run.task(live[c], e, h), s, (c, e, h) in broken)
                    running[f] = (c, s, e, h)
            if not running:
                break
            for f in wait(running, return_when=FIRST_COMPLETED)[0]:
                c, s, e, h = running.pop(f)
                idle.add(c)
                free.add(s)
                if f.exception():
                    if (c, e, h) not in broken:
                        raise f.exception()
                    broken.discard((c, e, h))  # run again from its checkpoint
                    continue
                for r in f.result():
                    run.took(r, e, h)
                left[c].remove(s)
                hops[c] += 1
                if left[c]:
                    continue
                if own_pace:
                    loss = run.means(e, [c])
                    loss = (run.validated(e, [c], validation, metric) or loss)[c]
                    epoch_of[c], hops[c] = e + 1, 0
                    for n in procedure.ended(c, e, loss):
                        if epoch_of[n] < epochs:
                            left[n] = visits(everyone, n)
            if own_pace or running or any(left[c] for c in live):
                continue
            # the epoch's end: everything has been visited
            epoch, ids = epoch_of[next(iter(live))], sorted(live)
            losses = run.means(epoch, ids)
            if not procedure:
                run.note(epoch, ids)
            else:
                losses = run.validated(epoch, ids, validation, metric) or losses
                keep, add = procedure(epoch, losses)
                live = {c: live[c] for c in keep} | {int(c["config_id"]): c for c in add}
                done.configs |= live
            if epoch + 1 >= epochs or not live:
                break
            everyone = sorted(live)
            epoch_of, hops = dict.fromkeys(live, epoch + 1), dict.fromkeys(live, 0)
            left, idle = {c: visits(everyone, c) for c in live}, set(live)
        run.validated_noted(validation, metric)
    finally:
        pool.shutdown()
        frames.free()
    done.live = sorted(live)
    return done


fit_async = fit


def replay(shards: DataFrame, p: int, configs: list[dict], log: list[tuple]) -> RunResult:
    """Train again in the visiting order of a log; every payload is the same to the bit."""
    filters = filters_of(configs)
    placed, run = place(shards, p, filters), _Run(shards.sparkSession, configs, None)
    left = sorted(log, key=lambda r: (r[1], r[2], r[0]))
    try:
        while left:
            wave, used, rest = [], set(), []
            for r in left:
                free = r[0] not in used and ("s", r[3]) not in used
                (wave if free else rest).append(r)
                used |= {r[0], ("s", r[3])}
            work = {r[3]: [run.task(run.result.configs[r[0]], r[1], r[2])] for r in wave}
            met = {r[0]: r for r in wave}
            for r in wave_plan(placed, work, filters).collect():
                run.took(r, *met[r["config_id"]][1:3])
            left = rest
    finally:
        placed.unpersist()
    return run.result


def validate(rows: DataFrame, states: Mapping[int, bytes], configs: list[dict]) -> DataFrame:
    """Mean loss and, for classifiers, accuracy of every model over rows: one scan for all models, whose payloads the tasks fetch by
    reference. config_id, rows, loss, accuracy. A model's row filter holds for its validation rows too."""
    by_id, filters = {int(c["config_id"]): c for c in configs}, filters_of(configs)
    named = states.refs if isinstance(states, States) else {}
    shared = rows.sparkSession.sparkContext.broadcast([(c, by_id[c], named.get(c), None if c in named else states[c]) for c in sorted(states)])

    def score(batches):
        models = [(c, config, load(files.get(ref) if ref else payload)["weights"]) for c, config, ref, payload in shared.value]
        for b, x, y in blocks(batches):
            out = []
            chosen = np.asarray(b.column("chosen").flatten()).reshape(b.num_rows, -1) if filters else None
            for c, config, weights in models:
                own = chosen[:, filters.index(config["row_filter"])] if config.get("row_filter") in filters else slice(None)
                z, t = (x[own][:, config["mask"]] if config.get("mask") else x[own]), y[own]
                if not len(t):
                    continue
                t = meaning(config, t)
                learner = build(config, z.shape[1])
                guess = np.asarray(learner.predict(weights, z), float)
                hits = None if config.get("arch", "linear") in ("linear", "fused") else float(((guess.argmax(1) if guess.ndim == 2 else guess >= 0.5) == t).sum())
                out.append((c, len(t), float(np.sum(learner.loss(weights, z, t))), hits))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int32()), pa.array([r[1] for r in out], pa.int64()), pa.array([r[2] for r in out]), pa.array([r[3] for r in out], pa.float64())], names=["config_id", "n", "total", "hits"])

    chosen = F.array(*[F.coalesce(F.expr(f), F.lit(False)) for f in filters]) if filters else F.array().cast("array<boolean>")
    parts = rows.select("features", "label", chosen.alias("chosen")).mapInArrow(score, "config_id int, n long, total double, hits double")
    return parts.groupBy("config_id").agg(F.sum("n").alias("rows"), (F.sum("total") / F.sum("n")).alias("loss"), (F.sum("hits") / F.sum("n")).alias("accuracy"))


def predictions(rows: DataFrame, payload: bytes, config: dict) -> DataFrame:
    """rows' row_id and label with the model's prediction."""

    def score(batches):
        for b in batches:
            n = b.num_rows
            x = np.asarray(b.column("features").flatten(), float).reshape(n, -1)
            z = x[:, config["mask"]] if config.get("mask") else x
            label = pa.array(meaning(config, np.asarray(b.column("label"), float)))
            yield pa.RecordBatch.from_arrays([b.column("row_id"), label, pa.array(np.asarray(build(config, z.shape[1]).predict(load(payload)["weights"], z), float))], names=["row_id", "label", "prediction"])

    return rows.select(F.col("row_id").cast("long"), F.col("label").cast("double"), "features").where(F.size("features") > 0).mapInArrow(score, "row_id long, label double, prediction double")
