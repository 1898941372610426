"""Placing shard passes: two invariants, several schedulers, bounds and a simulator.

A pass is (config, epoch, shard). A configuration runs one pass at a time and meets each shard once an epoch; a worker runs one
pass at a time. Schedules are small, configs x shards, and are made by the driver.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

PASSES = "config_id int, shard int, worker int, t_start double, t_end double"


def cyclic_waves(k: int, p: int) -> list[list[tuple[int, int]]]:
    """Waves of (config, shard): config c meets shard (c + w) mod max(k, p) in wave w, or idles."""
    m = max(k, p)
    return [[(c, (c + w) % m) for c in range(k) if (c + w) % m < p] for w in range(m)]


def random_waves(k: int, p: int, seed: int) -> list[list[tuple[int, int]]]:
    """The same wave structure under random names: a random Latin arrangement."""
    rng = np.random.default_rng(seed)
    m = max(k, p)
    cs, ss, ws = rng.permutation(m), rng.permutation(m), rng.permutation(m)
    waves = [[(int(c), int(ss[(cs[c] + w) % m])) for c in range(k)] for w in ws]
    return [[(c, s) for c, s in wave if s < p] for wave in waves]


def in_waves(t: np.ndarray, waves: list[list[tuple[int, int]]]) -> list[tuple]:
    """Passes of waves with a barrier: each wave starts when the longest pass of the one before has ended. No wave lasts longer than its
    passes together, so all of them end within min(k, p) times the lower bound."""
    out, now = [], 0.0
    for wave in waves:
        out += [(c, s, s, now, now + float(t[c, s])) for c, s in wave]
        now = max([now, *(r[4] for r in out[len(out) - len(wave) :])])
    return out


def _dense(t: np.ndarray, pick, speed=None, eligible=None, hosts=None, failures=(), leaves=None, joins=None) -> list[tuple]:
    """Event-driven placement that never lets a worker idle while it has an eligible pass.

    hosts[s]: workers that hold shard s (default: worker s). failures: passes (c, s) that fail once, at their end.
    leaves / joins: time at which a worker goes or comes; a leaving worker's shards are taken over by the next one.
    """
    k, p = t.shape
    hosts = [set(h) for h in (hosts or [[s] for s in range(p)])]
    workers = sorted({w for h in hosts for w in h} | set(joins or {}))
    speed = dict(enumerate(speed)) if speed is not None else {}
    left = {(c, s) for c in range(k) for s in range(p) if eligible is None or eligible[c][s]}
    fail, busy_c, out = set(failures), set(), []
    free = {w for w in workers if w not in (joins or {})}
    events: list[tuple] = [(at, 1, "join", w) for w, at in (joins or {}).items()] + [(at, 1, "leave", w) for w, at in (leaves or {}).items()]
    heapq.heapify(events)
    now = 0.0
    gone: set[int] = set()
    busy_s: set[int] = set()
    while left or events:
        for w in sorted(free):
            ready = sorted((c, s) for c, s in left if c not in busy_c and s not in busy_s and w in hosts[s])
            if ready:
                c, s = pick(ready)
                d = t[c, s] / speed.get(w, 1.0)
                left.discard((c, s))
                busy_c.add(c)
                busy_s.add(s)
                free.discard(w)
                heapq.heappush(events, (now + d, 0, "end", w, c, s, now))
        if not events:
            if left:
                raise ValueError("passes without an eligible worker")
            break
        e = heapq.heappop(events)
        now = e[0]
        if e[2] == "join":
            free.add(e[3])
            for h in hosts:
                h.add(e[3])
        elif e[2] == "leave":
            gone.add(e[3])
            free.discard(e[3])
            alive = [w for w in workers if w not in gone]
            for i, h in enumerate(hosts):
                h.discard(e[3])
                if not h and alive:
                    h.add(alive[i % len(alive)])
        else:
            _, _, _, w, c, s, began = e
            busy_c.discard(c)
            busy_s.discard(s)
            if w not in gone:
                free.add(w)
            if (c, s) in fail or (w in gone and began <= (leaves or {}).get(w, np.inf) < now):
                fail.discard((c, s))
                left.add((c, s))  # again, from the state it began with
            else:
                out.append((c, s, w, float(began), float(now)))
    return sorted(out, key=lambda r: (r[3], r[0]))


def random_dense(t: np.ndarray, seed: int = 0, **limits) -> list[tuple]:
    """Whenever a worker idles, a uniform choice among its eligible passes."""
    rng = np.random.default_rng(seed)
    return _dense(t, lambda ready: ready[int(rng.integers(len(ready)))], **limits)


def longest_first(t: np.ndarray, **limits) -> list[tuple]:
    """The configuration with most work in all, then the longest pass."""
    work = t.sum(1)
    return _dense(t, lambda ready: max(ready, key=lambda x: (work[x[0]], t[x], -x[0], -x[1])), **limits)


def cyclic(t: np.ndarray) -> list[tuple]:
    """Cyclic waves without barriers: a pass starts when its configuration and its shard are free."""
    k, p = t.shape
    at_c, at_s, out = [0.0] * k, [0.0] * p, []
    for wave in cyclic_waves(k, p):
        for c, s in wave:
            began = max(at_c[c], at_s[s])
            at_c[c] = at_s[s] = began + float(t[c, s])
            out.append((c, s, s, began, at_c[c]))
    return sorted(out, key=lambda r: (r[3], r[0]))


def makespan(passes: list[tuple]) -> float:
    return max((r[4] for r in passes), default=0.0)


def lower_bound(t: np.ndarray) -> float:
    """No schedule ends before its busiest configuration or its busiest shard; a dense one ends before twice this."""
    return float(max(t.sum(0).max(), t.sum(1).max())) if t.size else 0.0


def exact(t: np.ndarray) -> float:
    """The least makespan, by branch and bound over semi-active schedules; for up to about 4 x 4."""
    k, p = t.shape
    best = makespan(longest_first(t))
    target = lower_bound(t)

    def go(at_c, at_s, left):
        nonlocal best
        if best <= target + 1e-12:
            return
        if not left:
            best = min(best, max(max(at_c), max(at_s)))
            return
        bound = max(max(at_c[c] + sum(t[c, s] for x, s in left if x == c) for c in range(k)), max(at_s[s] + sum(t[c, s] for c, x in left if x == s) for s in range(p)))
        if bound >= best - 1e-12:
            return
        soonest = min(max(at_c[c], at_s[s]) + t[c, s] for c, s in left)
        for c, s in sorted(left, key=lambda x: max(at_c[x[0]], at_s[x[1]])):
            began = max(at_c[c], at_s[s])
            if began >= soonest:  # some other pass would fit in before it
                continue
            a, b = list(at_c), list(at_s)
            a[c] = b[s] = began + t[c, s]
            go(a, b, left - {(c, s)})

    go([0.0] * k, [0.0] * p, frozenset((c, s) for c in range(k) for s in range(p)))
    return float(best)


def times(k: int, p: int, seed: int) -> np.ndarray:
    """Pass times in [1, 4) from a hash."""
    import hashlib

    h = lambda c, s: int(hashlib.md5(f"{seed}:{c}:{s}".encode()).hexdigest()[:8], 16) / 2**32
    return np.array([[1 + 3 * h(c, s) for s in range(p)] for c in range(k)])


def frame(spark: SparkSession, passes: list[tuple]) -> DataFrame:
    return spark.createDataFrame(passes, PASSES)


def violations(passes: DataFrame, k: int, p: int) -> DataFrame:
    """rule, n: overlaps of a configuration, of a worker, and pairs that are not met exactly once."""
    def overlaps(key: str) -> DataFrame:
        before = F.max("t_end").over(Window.partitionBy(key).orderBy("t_start", "t_end").rowsBetween(Window.unboundedPreceding, -1))
        return passes.withColumn("before", before).agg(F.count(F.when(F.col("t_start") < F.col("before") - 1e-9, 1)).alias("n")).select(F.lit(f"{key} overlaps").alias("rule"), "n")

    spark = passes.sparkSession
    want = spark.range(k).select(F.col("id").cast("int").alias("config_id")).crossJoin(spark.range(p).select(F.col("id").cast("int").alias("shard")))
    met = want.join(passes.groupBy("config_id", "shard").count(), ["config_id", "shard"], "left")
    return overlaps("config_id").unionByName(overlaps("worker")).unionByName(met.agg(F.count(F.when(F.coalesce("count", F.lit(0)) != 1, 1)).alias("n")).select(F.lit("not met once").alias("rule"), "n"))


def expand_passes(configs: DataFrame, n_shards: int, epochs: int) -> DataFrame:
    """Every training query as its passes: config_id, epoch, shard."""
    return configs.select("config_id", F.explode(F.sequence(F.lit(0), F.lit(epochs - 1))).alias("epoch")).select("config_id", "epoch", F.explode(F.sequence(F.lit(0), F.lit(n_shards - 1))).alias("shard"))


def estimate(shard_rows: DataFrame, row_cost: float) -> DataFrame:
    """Pass time of each shard from its rows and a piloted cost a row."""
    return shard_rows.groupBy("shard").agg(F.count(F.lit(1)).alias("rows")).withColumn("t", F.col("rows") * row_cost)
