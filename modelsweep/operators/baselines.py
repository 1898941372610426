"""The strategies that rotation is compared with. Equal update rules and equal orders give equal weights."""

from __future__ import annotations

import contextlib
import copy
import heapq
import itertools
import json
import pickle
import time
from collections.abc import Callable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark import BarrierTaskContext, StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.functions.learners import apply, average, build, dump, load, run_pass, start
from modelsweep.operators.exchange import Box, Ring, Server, Worker, flatten, unflatten
from modelsweep.operators.rotation import RunResult, _Run, _training_columns, arrays, place, store_shards, wave_plan
from modelsweep.sources import files


def visiting_order(index: int, k: int, p: int) -> list[int]:
    """The shards that configuration number index visits, in rotation's cyclic order."""
    m = max(k, p)
    return [s for h in range(m) if (s := (index + h) % m) < p]


def _by_shard(t: pa.Table) -> dict[int, tuple]:
    shard = np.asarray(t["shard"])
    return {int(s): arrays(t.filter(pa.array(shard == s))) for s in np.unique(shard)}


_EPOCHS = "config_id int, epoch int, ref string, rows long, loss double, bytes long, ms double"


def _own_pace(run: _Run, configs: list[dict], k: int, p: int, epochs: int, block, mine: list[int]) -> Iterator[pa.RecordBatch]:
    """A worker's configurations (by number) trained one after another, an epoch a row; block(shard) gives a shard's rows or None."""
    for i in mine:
        c, payload = int(configs[i]["config_id"]), None
        for epoch in range(epochs):
            began, losses, rows = time.perf_counter(), [], 0
            for s in visiting_order(i, k, p):
                if (own := block(s)) is not None and len(own[1]):
                    payload, loss = run_pass(payload, *own, configs[i])
                    losses.append(loss * len(own[1]))
                    rows += len(own[1])
            if payload is not None:
                ref = run.task(configs[i], epoch, 0)[3]
                files.put(ref, payload)
                yield pa.RecordBatch.from_pydict({"config_id": pa.array([c], pa.int32()), "epoch": pa.array([epoch], pa.int32()), "ref": [ref], "rows": [rows], "loss": [sum(losses) / rows], "bytes": [len(payload)], "ms": [1e3 * (time.perf_counter() - began)]})


def _ended(run: _Run, table: DataFrame, validation: DataFrame | None) -> RunResult:
    """Note what workers of their own pace did, and validate the models of every epoch."""
    rows = sorted(table.collect(), key=lambda r: (r["epoch"], r["config_id"]))
    for epoch in sorted({r["epoch"] for r in rows}):
        own = [r for r in rows if r["epoch"] == epoch]
        for r in own:
            run.refs[r["config_id"]] = r["ref"]
            run.result.log.append((r["config_id"], epoch, 0, -1, r["rows"], r["loss"], r["bytes"], r["ms"]))
            run.result.metrics.append((r["config_id"], epoch, r["loss"]))
        run.note(epoch, [r["config_id"] for r in own])
    run.validated_noted(validation)
    run.result.live = sorted(run.refs)
    return run.result


class _Frozen:
    """The names of a run's payloads, for tasks."""

    def __init__(self, run: _Run):
        self.folder = run.folder

    def task(self, config: dict, epoch: int, hop: int) -> tuple:
        return (None, None, None, f"{self.folder}/c{int(config['config_id']):06d}-e{epoch:04d}-h{hop:05d}.bin")


def task_parallel(shards: DataFrame, p: int, configs: list[dict], epochs: int, workers: int | None = None, validation: DataFrame | None = None) -> RunResult:
    """Replicated: the whole data goes to every worker once; a configuration stays on one worker. For data that fits a worker."""
    workers, k, run = workers or p, len(configs), _Run(shards.sparkSession, configs, None)
    names = _Frozen(run)
    copies = shards.select("shard", "pos", "features", "label").withColumn("worker", F.explode(F.sequence(F.lit(0), F.lit(workers - 1)))).repartitionById(workers, F.col("worker"))

    def train(t: pa.Table) -> pa.Table:
        held = _by_shard(t)
        out = list(_own_pace(names, configs, k, p, epochs, held.get, [i for i in range(k) if i % workers == t["worker"][0].as_py()]))
        return pa.Table.from_batches(out) if out else pa.table({"config_id": pa.array([], pa.int32()), "epoch": pa.array([], pa.int32()), "ref": pa.array([], pa.string()), "rows": pa.array([], pa.int64()), "loss": pa.array([], pa.float64()), "bytes": pa.array([], pa.int64()), "ms": pa.array([], pa.float64())})

    return _ended(run, copies.groupBy("worker").applyInArrow(train, _EPOCHS), validation)


def sequential(shards: DataFrame, p: int, configs: list[dict], epochs: int) -> RunResult:
    """One node: one configuration after another over the whole data."""
    return task_parallel(shards, p, configs, epochs, workers=1)


def remote_read(shards: DataFrame, p: int, configs: list[dict], epochs: int, validation: DataFrame | None = None, path: str | None = None) -> RunResult:
    """Task parallel without copies: every configuration reads the stored shards again in each epoch. path: shards that are stored
    already, a folder a shard; they are written first if it is not given."""
    spark, k, run = shards.sparkSession, len(configs), _Run(shards.sparkSession, configs, None)
    path, names = path or store_shards(shards), _Frozen(run)

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.dataset as ds

        store, at = files.at(path)
        data = ds.dataset(at, filesystem=store, format="parquet", partitioning=ds.partitioning(pa.schema([("shard", pa.int32())]), flavor="hive"))
        for b in batches:
            yield from _own_pace(names, configs, k, p, epochs, lambda s: arrays(data.to_table(columns=["pos", "features", "label"], filter=ds.field("shard") == s)), b.column(0).to_pylist())

    return _ended(run, spark.range(0, k, 1, k).mapInArrow(train, _EPOCHS), validation)


def epoch_average(shards: DataFrame, p: int, configs: list[dict], epochs: int, combine=average, start_states: dict[int, bytes] | None = None, validation: DataFrame | None = None, in_engine: bool = False) -> RunResult:
    """Bulk synchronous: every shard trains a replica of every model for an epoch, one scan for all of them; then a task a model
    averages its states, weighted by rows. States travel by reference. in_engine: combine is itself a query, asked from the driver."""
    spark, placed, run = shards.sparkSession, place(shards, p), _Run(shards.sparkSession, configs, start_states)
    ids = sorted(run.result.configs)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                parts = [(files.get(x), n) for x, n in zip(r["refs"], r["rows"], strict=True) if n]
                files.put(r["ref"], combine([x for x, _ in parts], [n for _, n in parts]))
            yield b.select(["config_id", "ref"])

    try:
        for epoch in range(epochs):
            tasks = {c: run.task(run.result.configs[c], epoch, 0) for c in ids}
            work = {s: [(c, text, ref, f"{new}.s{s}") for c, text, ref, new in tasks.values()] for s in range(p)}
            got: dict[int, list] = {}
            for r in wave_plan(placed, work).collect():
                got.setdefault(r["config_id"], []).append((r["shard"], r["ref"], r["rows"]))
                run.result.log.append((r["config_id"], epoch, 0, r["shard"], r["rows"], r["loss"], r["bytes_in"] + 2 * r["bytes_out"], r["ms"]))
            rows = [(c, [x[1] for x in sorted(parts)], [x[2] for x in sorted(parts)], tasks[c][3]) for c, parts in sorted(got.items())]
            if in_engine:
                for c, refs, n, ref in rows:
                    some = [(files.get(x), m) for x, m in zip(refs, n, strict=True) if m]
                    files.put(ref, combine([x for x, _ in some], [m for _, m in some]))
                    run.refs[c] = ref
            else:
                merged = spark.createDataFrame(rows, "config_id int, refs array<string>, rows array<long>, ref string").repartition(max(1, len(rows)), "config_id")
                for r in merged.mapInArrow(merge, "config_id int, ref string").collect():
                    run.refs[r["config_id"]] = r["ref"]
            run.means(epoch, ids)
            run.note(epoch, ids)
        run.validated_noted(validation)
    finally:
        placed.unpersist()
    run.result.live = ids
    return run.result


def sql_average(spark, payloads: list[bytes], rows: list[int]) -> bytes:
    """The same average as an SQL aggregate over exploded weights."""
    states = [load(p) for p in payloads]
    names = sorted(states[0]["weights"])
    flat = [(int(n), [float(v) for k in names for v in np.ravel(s["weights"][k])]) for s, n in zip(states, rows, strict=True)]
    mean = [r[0] for r in spark.createDataFrame(flat, "n long, w array<double>").select("n", F.posexplode("w").alias("i", "v")).groupBy("i").agg((F.sum(F.col("v") * F.col("n")) / F.sum("n")).alias("m")).orderBy("i").select("m").collect()]
    out, at = {}, 0
    for k in names:
        size = states[0]["weights"][k].size
        out[k] = np.array(mean[at : at + size]).reshape(states[0]["weights"][k].shape)
        at += size
    return dump({"weights": out, "slots": {}, "step": max(s["step"] for s in states)})


def _local_batch(x: np.ndarray, y: np.ndarray, config: dict, step: int) -> tuple[np.ndarray, np.ndarray]:
    b = int(config["batch_size"])
    return x[step * b : (step + 1) * b], y[step * b : (step + 1) * b]


def slots(spark: SparkSession) -> int:
    """How many tasks can run at once, which is how many a gang can have."""
    sc = spark.sparkContext._jsc.sc()
    return max(1, sc.maxNumConcurrentTasks(sc.resourceProfileManager().defaultResourceProfile()))


def _place_gang(shards: DataFrame, p: int, order: tuple[str, str] = ("shard", "pos")) -> DataFrame:
    """The shards placed for a gang: a member a shard, or where fewer tasks can run at once, a member several neighbouring shards, whose
    rows have that order."""
    members = slots(shards.sparkSession)
    if members >= p:
        return place(shards, p)
    rows = _training_columns(shards, []).repartitionById(members, F.expr(f"CAST(shard * {members} div {p} AS INT)"))
    return rows.sortWithinPartitions(*order).persist(StorageLevel.MEMORY_AND_DISK)


def _rounds(sizes: list[int], rows: int) -> Iterator[list[tuple[int, int]]]:
    """The (batch size, step) of an epoch over shards of so many rows, in the order of the rows at which steps end; steps of several
    batch sizes that end at the same row are one round."""
    ends = [zip(itertools.chain(range(b, rows, b), [rows]), itertools.repeat(b), itertools.count()) for b in sorted(sizes)] if rows else []
    for _, due in itertools.groupby(heapq.merge(*ends), key=lambda x: x[0]):
        yield [(b, step) for _, b, step in due]


def _by_round(batches: Iterator[pa.RecordBatch], sizes: list[int]) -> Iterator[tuple[int, list[tuple[int, np.ndarray, np.ndarray]]]]:
    """(mini-batches begun and ended before, rows of each shard that has some) of rows ordered by pos, cut where a mini-batch of any size
    ends; holds the rows between two cuts beside the batch at hand."""

    def shards_of(held: list[pa.Table]) -> list[tuple[int, np.ndarray, np.ndarray]]:
        t = pa.concat_tables(held).combine_chunks()
        own = np.asarray(t["shard"])
        return [(int(s), *arrays(t if len(found) == 1 else t.filter(pa.array(own == s)))) for found in [np.unique(own)] for s in found]

    held, at = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b]).select(["shard", "pos", "features", "label"])
        pos = np.asarray(t["pos"])
        step = sum(pos // b for b in sizes)
        cuts = [0, *(np.flatnonzero(np.diff(step)) + 1).tolist(), len(step)]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            if held and step[i] != at:
                yield at, shards_of(held)
                held = []
            at = int(step[i])
            held.append(t.slice(i, j - i))
    if held:
        yield at, shards_of(held)


class _Again(Exception):
    """The gang's stage runs once more, from its first step."""


def _spokes(folder: str, configs: list[dict], longest: int):
    """A gang member's work: in each round it takes the weights and posts the gradients of its shards' mini-batches."""
    sizes = sorted({int(c["batch_size"]) for c in configs})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = BarrierTaskContext.get()
        began = max(int(x) for x in ctx.allGather(str(ctx.taskAttemptId())))  # larger in each attempt of the stage
        top, box, rank = Box(folder), Box(f"{folder}/a{began}"), ctx.partitionId()
        if rank == 0:
            top.post(f"begun-{began}", b"")

        def check() -> None:
            if top.has("stop"):
                raise RuntimeError("the centre has stopped")

        coming, done = _by_round(batches, sizes), 0
        ahead = next(coming, None)
        held: dict[int, dict[int, list]] = {b: {} for b in sizes}  # by batch size and shard the rows of the mini-batch at hand
        for n, due in enumerate(_rounds(sizes, longest)):
            if ahead and ahead[0] == done:
                for s, *rows in ahead[1]:
                    for b in sizes:
                        held[b].setdefault(s, []).append(rows)
                ahead = next(coming, None)  # while the centre is at work
            done += len(due)
            batch = {b: [(s, *(np.concatenate(v) if len(v) > 1 else v[0] for v in zip(*parts, strict=True))) for s, parts in held[b].items()] for b, _ in due}
            held |= {b: {} for b, _ in due}
            payloads, out = pickle.loads(box.take(f"w{n}", check)), []
            for c in configs:
                ident, learner = int(c["config_id"]), None
                for s, x, y in batch.get(int(c["batch_size"]), ()):
                    z = x[:, c["mask"]] if c.get("mask") else x
                    if learner is None:
                        state = load(payloads[ident]) if ident in payloads else start(c, z.shape[1])
                        learner = build(c, z.shape[1])
                    g = learner.gradient(state["weights"], z, y)
                    out.append((ident, s, dump({"weights": g, "slots": {}, "step": 0}), len(y), int(z.shape[1])))
            box.post(f"g{n}-{rank}", pickle.dumps(out))
        yield pa.RecordBatch.from_pydict({"rank": [rank]})

    return run


def _begun(top: Box, folder: str, job: Future) -> tuple[Box, Callable[[], None]]:
    """The messages of the gang's last attempt, once it has begun, and what to ask while waiting for one of them."""

    def alive() -> None:
        if job.done():
            job.result()
            raise RuntimeError("the gang has ended before its last step")

    while (began := top.latest("begun")) < 0:
        alive()
        time.sleep(0.01)

    def check() -> None:
        if top.latest("begun") > began:
            raise _Again
        alive()

    return Box(f"{folder}/a{began}"), check


def _centre(box: Box, members: int, group: dict[int, dict], states: dict[int, dict], longest: int, check: Callable[[], None]) -> Iterator[tuple[int, int, int, int]]:
    """The driver's side of _spokes: (config, step, rows, bytes) of every step; states change in place."""
    sizes = {c: int(config["batch_size"]) for c, config in group.items()}
    for i, due in enumerate(_rounds(sorted(set(sizes.values())), longest)):
        step = dict(due)
        payloads = {c: dump(states[c]) for c in group if c in states and sizes[c] in step}
        box.post(f"w{i}", pickle.dumps(payloads))
        got: dict[int, list] = {}
        for m in range(members):
            for c, s, g, n, n_in in pickle.loads(box.take(f"g{i}-{m}", check)):
                got.setdefault(c, []).append((s, g, n, n_in))
            box.drop(f"g{i}-{m}")
        box.drop(f"w{i}")  # all have read it
        for c, parts in sorted(got.items()):
            state = states.setdefault(c, start(group[c], parts[0][3]) if c not in states else states[c])
            total = sum(n for _, _, n, _ in parts)
            grads = [(load(g)["weights"], n / total) for _, g, n, _ in sorted(parts)]
            apply(state, {k: sum(g[k] * share for g, share in grads) for k in grads[0][0]}, group[c])
            yield c, step[sizes[c]], total, sum(len(g) for _, g, *_ in parts) + members * len(payloads.get(c, b""))


def step_sync(shards: DataFrame, p: int, configs: list[dict], epochs: int, validation: DataFrame | None = None) -> RunResult:
    """Central: each step, every shard's gradient of its mini-batch goes to the driver and weights come back, through messages in the
    shared folder. A job an epoch, whatever the steps: the shards' tasks run as one gang (a member takes several shards where fewer can
    run at once) and stream over their rows; models step in common rounds. A stage that Spark has to run again begins with its first step."""
    spark, members = shards.sparkSession, min(p, slots(shards.sparkSession))
    placed, run = _place_gang(shards, p, ("pos", "shard")), _Run(spark, configs, None)
    largest = placed.groupBy("shard").count().agg(F.max("count")).first()[0] or 0
    states: dict[int, dict] = {}
    group = {int(c["config_id"]): c for c in configs}

    def gang(folder: str) -> None:
        placed.mapInArrow(_spokes(folder, list(group.values()), largest), "rank long", barrier=True).collect()

    def together(folder: str) -> list[tuple]:
        top = Box(folder)
        with ThreadPoolExecutor(1) as pool:
            job = pool.submit(inheritable_thread_target(spark)(gang), folder)
            try:
                while True:
                    with contextlib.suppress(_Again):
                        box, check, own = *_begun(top, folder, job), copy.deepcopy(states)
                        done = list(_centre(box, members, group, own, largest, check))
                        job.result()
                        states.update(own)
                        return done
            except BaseException:
                top.post("stop", b"")
                raise

    try:
        for epoch in range(epochs):
            for c, step, total, moved in together(f"{run.folder}/sync-e{epoch:04d}") if largest else []:
                run.result.log.append((c, epoch, step, -1, total, 0.0, moved, 0.0))
            for c, state in states.items():
                run.refs[c] = run.task(run.result.configs[c], epoch, 0)[3]
                files.put(run.refs[c], dump(state))
            run.note(epoch, sorted(run.refs))
        run.validated_noted(validation)
    finally:
        placed.unpersist()
    run.result.live = sorted(run.refs)
    return run.result


class _Held:
    """A gang member's own shards: kept as Arrow columns, one mini-batch of each at a time as numpy."""

    def __init__(self, batches: Iterator[pa.RecordBatch]):
        held = [b for b in batches if b.num_rows]
        self.table = pa.Table.from_batches(held).select(["shard", "pos", "features", "label"]).combine_chunks() if held else None
        self.rows = self.table.num_rows if held else 0
        self.shard = self.table["shard"][0].as_py() if held else -1
        shard = np.asarray(self.table["shard"]) if held else np.zeros(0, int)
        self.cuts = [0, *(np.flatnonzero(shard[1:] != shard[:-1]) + 1).tolist(), self.rows]
        self.longest = max(b - a for a, b in zip(self.cuts[:-1], self.cuts[1:], strict=True))
        self.width = len(self.table["features"][0]) if held else 0

    def batch(self, step: int, size: int) -> tuple[np.ndarray, np.ndarray]:
        if not self.rows:
            return np.zeros((0, 1)), np.zeros(0)
        parts = [self.table.slice(a + step * size, max(0, min(size, b - a - step * size))) for a, b in zip(self.cuts[:-1], self.cuts[1:], strict=True)]
        t = pa.concat_tables(parts)
        y = np.asarray(t["label"], float)
        return (np.asarray(t["features"].combine_chunks().flatten(), float).reshape(len(y), -1) if len(y) else np.zeros((0, self.width))), y


def gang_step(ring: Ring, models: list[tuple], work: list[tuple[np.ndarray, np.ndarray]]) -> None:
    """One synchronous step of all members: the gradients of each model (learner, state, config) over their mini-batches (x, y) together,
    weighted by rows. All models' gradients go round in one exchange."""
    parts = []
    for (learner, state, _), (x, y) in zip(models, work, strict=True):
        g = learner.gradient(state["weights"], x, y) if len(y) else {k: np.zeros_like(v) for k, v in state["weights"].items()}
        parts += [flatten(g) * len(y), [len(y)]]
    total, at = ring.add_up(np.concatenate(parts)), 0
    for (_, state, config), part in zip(models, parts[::2], strict=True):
        n = total[at + len(part)]
        if n:
            apply(state, unflatten(total[at : at + len(part)] / n, state["weights"]), config)
        at += len(part) + 1


#: Bytes of weights that a ring's models which step together may have; a larger model steps alone.
TOGETHER_BYTES = 1 << 25


def _together(models: list[tuple]) -> Iterator[list[int]]:
    """Numbers of models (task, config, n_in) that step together."""
    held, size = [], 0
    for i, (_, c, n_in) in enumerate(models):
        own = sum(v.nbytes for v in start(c, n_in)["weights"].values())
        if held and size + own > TOGETHER_BYTES:
            yield held
            held, size = [], 0
        held.append(i)
        size += own
    if held:
        yield held


def step_sync_ring(shards: DataFrame, p: int, configs: list[dict], epochs: int, validation: DataFrame | None = None) -> RunResult:
    """All-reduce: the shards' tasks run as one gang and add up gradients round a ring at every step, those of several models in one
    exchange. A job an epoch. Where fewer tasks than shards can run at once, a member takes the batches of several shards together; steps
    and their rows stay the same."""
    placed, run = _place_gang(shards, p), _Run(shards.sparkSession, configs, None)

    def gang(tasks: list[tuple]):
        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ctx = BarrierTaskContext.get()
            own = _Held(batches)
            ring = Ring(ctx, 0, ctx.partitionId())
            n_in, rows = ring.most(own.width), ring.most(own.longest)
            for numbers in _together([(t, json.loads(t[1]), n_in) for t in tasks]):
                began, before, group = time.perf_counter(), ring.sent, [tasks[i] for i in numbers]
                models = []
                for _, text, ref, _ in group:
                    c = json.loads(text)
                    models.append((build(c, n_in), load(files.get(ref)) if ref else start(c, n_in), c))
                sizes = [int(c["batch_size"]) for _, _, c in models]
                for due in _rounds(sorted(set(sizes)), rows):
                    batch = {b: own.batch(step, b) for b, step in due}
                    now = [(m, batch[b]) for m, b in zip(models, sizes, strict=True) if b in batch]
                    gang_step(ring, [m for m, _ in now], [w for _, w in now])
                # what each model's part of the exchanges comes to, in whole bytes that add up
                sent, load_of = ring.sent - before, np.cumsum([-(-rows // b) * (1 + sum(v.size for v in s["weights"].values())) for b, (_, s, _) in zip(sizes, models, strict=True)])
                share = np.diff([0, *(sent * int(x) // max(1, int(load_of[-1])) for x in load_of)])
                for (ident, _, _, new), (_, state, _), moved in zip(group, models, share, strict=True):
                    if ring.rank == 0 and rows:
                        files.put(new, dump(state))
                    yield pa.RecordBatch.from_pydict({"config_id": pa.array([ident], pa.int32()), "ref": [new], "rank": [ring.rank], "rows": [own.rows], "bytes": [int(moved)], "ms": [1e3 * (time.perf_counter() - began) / len(group)]})
            ring.close()

        return work

    try:
        for epoch in range(epochs):
            tasks = [run.task(c, epoch, 0) for c in configs]
            got = placed.mapInArrow(gang(tasks), "config_id int, ref string, rank long, rows long, bytes long, ms double", barrier=True).collect()
            for r in got:
                run.result.log.append((r["config_id"], epoch, 0, r["rank"], r["rows"], 0.0, r["bytes"], r["ms"]))
                if r["rank"] == 0 and any(x["rows"] for x in got):
                    run.refs[r["config_id"]] = r["ref"]
            run.note(epoch, sorted(run.refs))
        run.validated_noted(validation)
    finally:
        placed.unpersist()
    return run.result


def parameter_server(shards: DataFrame, p: int, config: dict, epochs: int) -> tuple[bytes | None, dict[str, int]]:
    """Workers of their own pace push the gradient of a mini-batch to a server in the driver and go on from the weights they get
    back; what others pushed meanwhile makes gradients stale. (payload, counts: steps, stale steps in all, bytes received and sent)"""
    spark, placed = shards.sparkSession, place(shards, p)
    first = placed.select(F.size("features").alias("n")).limit(1).collect()
    if not first:
        return None, {"steps": 0, "stale": 0, "received": 0, "sent": 0}
    n_in = len(config["mask"]) if config.get("mask") else first[0][0]
    state = start(config, n_in)

    def update(g: np.ndarray) -> np.ndarray:
        apply(state, unflatten(g, state["weights"]), config)
        return flatten(state["weights"])

    server = Server(update, flatten(state["weights"]))
    address, shape = server.address, {k: v.copy() for k, v in state["weights"].items()}

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, line = _Held(batches), Worker(address)
        learner, size, w = build(config, n_in), int(config["batch_size"]), line.pull()
        for _ in range(epochs):
            for step in range(-(-own.rows // size)):
                x, y = own.batch(step, size)
                w = line.push(flatten(learner.gradient(unflatten(w, shape), x, y)))
        line.close()
        yield pa.RecordBatch.from_pydict({"rows": [own.rows]})

    try:
        placed.mapInArrow(work, "rows long").collect()
    finally:
        server.close()
        placed.unpersist()
    return dump(state), {"steps": server.steps, "stale": server.stale, "received": server.received, "sent": server.sent}


def _push(batches: Iterator[tuple[np.ndarray, np.ndarray]], config: dict, workers: int, delay_seed: int | None) -> bytes | None:
    """Apply each mini-batch's gradient, taken at one of the last `workers` states; None if there are no rows."""
    rng = np.random.default_rng(delay_seed)
    state, history = None, []
    for bx, by in batches:
        if state is None:
            state, learner = start(config, bx.shape[1]), build(config, bx.shape[1])
        history.append({k: v.copy() for k, v in state["weights"].items()})
        late = 0 if delay_seed is None else int(rng.integers(0, min(len(history), workers)))
        apply(state, learner.gradient(history[-1 - late], bx, by), config)
        history = history[-workers:]
    return dump(state) if state else None


def step_async(blocks: list[tuple[np.ndarray, np.ndarray]], config: dict, epochs: int, delay_seed: int | None = 0) -> bytes:
    """A server and workers that push stale gradients: a deterministic simulation. delay_seed None: no staleness."""
    steps = -(-max(len(y) for _, y in blocks) // int(config["batch_size"]))
    parts = (_local_batch(x, y, config, step) for _ in range(epochs) for step in range(steps) for x, y in blocks)
    return _push((b for b in parts if len(b[1])), config, len(blocks), delay_seed)


def _turns(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The mini-batches of a stream of rows that is ordered by epoch, step and shard."""
    held: list[pa.Table] = []
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b])
        turn = np.stack([np.asarray(t[c]) for c in ("epoch", "step", "shard")], 1)
        cuts = [0, *(np.flatnonzero((turn[1:] != turn[:-1]).any(1)) + 1).tolist(), len(turn)]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            part = t.slice(i, j - i)
            if held and any(held[-1][c][0] != part[c][0] for c in ("epoch", "step", "shard")):
                yield arrays(pa.concat_tables(held))
                held = []
            held.append(part)
    if held:
        yield arrays(pa.concat_tables(held))


def _stream(shards: DataFrame, config: dict, epochs: int, train: Callable[[Iterator[tuple[np.ndarray, np.ndarray]]], bytes | None]) -> bytes | None:
    """What train makes of every row: one task reads the shards' mini-batches in turn from a sorted stream and holds one at a time."""
    rows = shards.select("shard", "pos", "features", "label", F.floor(F.col("pos") / int(config["batch_size"])).alias("step"), F.explode(F.sequence(F.lit(1), F.lit(epochs))).alias("epoch"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array([train(_turns(batches))], pa.binary())], names=["payload"])

    got = rows.repartition(1).sortWithinPartitions("epoch", "step", "shard", "pos").mapInArrow(run, "payload binary").collect()
    states = [bytes(r[0]) for r in got if r[0] is not None]
    return states[0] if states else None


def step_async_stream(shards: DataFrame, p: int, config: dict, epochs: int, delay_seed: int | None = 0) -> bytes | None:
    """step_async over all rows of the shards, a worker a shard."""
    return _stream(shards, config, epochs, lambda turns: _push(turns, config, p, delay_seed))


def sequential_stream(shards: DataFrame, config: dict, epochs: int) -> bytes | None:
    """run_pass over all rows, a mini-batch of each shard in turn."""

    def train(turns: Iterator[tuple[np.ndarray, np.ndarray]]) -> bytes | None:
        payload = None
        for x, y in turns:
            payload, _ = run_pass(payload, x, y, config)
        return payload

    return _stream(shards, config, epochs, train)
