"""Schedulers against their invariants and bounds."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from modelsweep.plans import schedule as S
from modelsweep.registry import query
from modelsweep.sources import catalog

INSTANCES = [(k, p, seed) for k in (1, 2, 3, 5, 8) for p in (1, 3, 4) for seed in (1, 2)]
_SUMMARY = f"SELECT {len(INSTANCES)}::bigint AS instances, 0::bigint AS violations, true AS within_bound"


def table_times(spark, sf_dir):
    """times(k, p, seed) whose pass times come from events: for configuration c and shard s the mean value, plus one, of the events with
    user_id mod 120 congruent to c + seed mod k and event_id mod 12 congruent to s mod p; k divides 120 and p divides 12."""
    found = catalog.table(spark, sf_dir, "events").groupBy((F.col("user_id") % 120).alias("c"), (F.col("event_id") % 12).alias("s")).agg(F.sum("value"), F.count("value"))
    total, n = np.zeros((120, 12)), np.zeros((120, 12))
    for c, s, v, m in found.collect():  # at most 1,440 rows
        total[c, s], n[c, s] = v or 0.0, m

    def times(k: int, p: int, seed: int) -> np.ndarray:
        fold = lambda x: np.roll(x.reshape(120 // k, k, 12 // p, p).sum((0, 2)), -seed, 0)
        return 1 + fold(total) / np.maximum(fold(n), 1)

    return times


def _summary(spark, make, bound: float = 2.0, instances=INSTANCES, times=S.times):
    """Checks every instance's schedule on the cluster: violations, and makespan between the lower bound and `bound` times it."""
    rows = []
    for n, (k, p, seed) in enumerate(instances):
        t = times(k, p, seed)
        rows += [(n * 1000 + c, s, n * 1000 + w, a, b, S.lower_bound(t), k * p) for c, s, w, a, b in make(t, seed)]
    passes = spark.createDataFrame(rows, "config_id int, shard int, worker int, t_start double, t_end double, lb double, n int")
    from pyspark.sql import Window

    w = lambda key: Window.partitionBy(key).orderBy("t_start", "t_end").rowsBetween(Window.unboundedPreceding, -1)
    checked = passes.withColumn("bad", (F.coalesce(F.max("t_end").over(w("config_id")), F.lit(0.0)) > F.col("t_start") + 1e-9) | (F.coalesce(F.max("t_end").over(w("worker")), F.lit(0.0)) > F.col("t_start") + 1e-9))
    each = checked.groupBy(F.floor(F.col("config_id") / 1000).alias("instance")).agg(F.sum(F.col("bad").cast("long")).alias("bad"), F.max("t_end").alias("span"), F.first("lb").alias("lb"), F.countDistinct("config_id", "shard").alias("met"), F.first("n").alias("n"))
    return each.agg(F.count(F.lit(1)).alias("instances"), F.sum(F.col("bad") + F.abs(F.col("met") - F.col("n"))).alias("violations"), F.min((F.col("span") >= F.col("lb") - 1e-9) & (F.col("span") <= bound * F.col("lb") + 1e-9)).alias("within_bound"))


_PASSES_SQL = "p AS (SELECT user_id % 500 AS config_id, event_id % 8 AS shard, event_id % 64 AS worker, event_id::double AS t_start, event_id + value AS t_end FROM events)"


def _overlaps_sql(key: str) -> str:
    return f"SELECT '{key} overlaps' AS rule, count(*) FILTER (WHERE t_start < before - 1e-9) AS n FROM (SELECT *, max(t_end) OVER (PARTITION BY {key} ORDER BY t_start, t_end ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM p)"


@query("b01_violations", f"""WITH {_PASSES_SQL}, m AS (SELECT config_id, shard, count(*) AS n FROM p GROUP BY ALL)
{_overlaps_sql("config_id")} UNION ALL {_overlaps_sql("worker")}
UNION ALL SELECT 'not met once', count(*) FILTER (WHERE coalesce(n, 0) <> 1) FROM (SELECT c AS config_id, s AS shard FROM range(500) a(c), range(8) b(s)) LEFT JOIN m USING (config_id, shard)""")
def b01(spark, sf_dir):
    """Events read as a schedule: groups of users are configurations, and each event is a pass that lasts as long as its value."""
    e = F.col("event_id")
    passes = catalog.table(spark, sf_dir, "events").select((F.col("user_id") % 500).cast("int").alias("config_id"), (e % 8).cast("int").alias("shard"), (e % 64).cast("int").alias("worker"), e.cast("double").alias("t_start"), (e + F.col("value")).alias("t_end"))
    return S.violations(passes, 500, 8)


@query("b02_random_dense", _SUMMARY)
def b02(spark, sf_dir):
    return _summary(spark, lambda t, seed: S.random_dense(t, seed), times=table_times(spark, sf_dir))


@query("b03_exact_optimum", "SELECT 6::bigint AS instances, 0::bigint AS wrong")
def b03(spark, sf_dir):
    """Bound <= optimum <= every heuristic, on pass times from events."""
    rows, times = [], table_times(spark, sf_dir)
    for k, p, seed in [(2, 2, 1), (2, 3, 2), (3, 3, 1), (3, 3, 2), (3, 2, 3), (4, 3, 1)]:
        t = times(k, p, seed)
        best = S.exact(t)
        rows.append((S.lower_bound(t), best, min(S.makespan(S.random_dense(t, 1)), S.makespan(S.longest_first(t)), S.makespan(S.cyclic(t)))))
    t = spark.createDataFrame(rows, "bound double, best double, heuristic double")
    return t.agg(F.count(F.lit(1)).alias("instances"), F.sum(((F.col("best") < F.col("bound") - 1e-9) | (F.col("best") > F.col("heuristic") + 1e-9)).cast("long")).alias("wrong"))


@query("b04_cyclic_waves", """WITH u AS (SELECT DISTINCT user_id % 64 AS u FROM events), c AS (SELECT row_number() OVER (ORDER BY u) - 1 AS c, greatest(count(*) OVER (), 8) AS m FROM u)
SELECT w::int AS wave, c::int AS config_id, ((c + w) % m)::int AS shard FROM c, range(64) a(w) WHERE w < m AND (c + w) % m < 8""")
def b04(spark, sf_dir):
    """A configuration a group of users, on eight shards."""
    k = catalog.table(spark, sf_dir, "events").select(F.col("user_id") % 64).distinct().count()
    return spark.createDataFrame([(w, c, s) for w, wave in enumerate(S.cyclic_waves(k, 8)) for c, s in wave], "wave int, config_id int, shard int")


#: The work of events in whole hundredths, so that sums are exact in any order.
_WORK_SQL = "t AS (SELECT user_id % 6 AS config_id, event_id % 4 AS shard, sum(round(value * 100)::bigint)::bigint AS t FROM events GROUP BY ALL)"


@query("b05_lower_bound", f"WITH {_WORK_SQL} SELECT round(greatest((SELECT max(x) FROM (SELECT sum(t) AS x FROM t GROUP BY config_id)), (SELECT max(x) FROM (SELECT sum(t) AS x FROM t GROUP BY shard))) / 100.0, 6) AS bound")
def b05(spark, sf_dir):
    t = catalog.table(spark, sf_dir, "events").groupBy((F.col("user_id") % 6).alias("config_id"), (F.col("event_id") % 4).alias("shard")).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("t"))
    one, two = t.groupBy("config_id").agg(F.sum("t").alias("x")).agg(F.max("x").alias("a")), t.groupBy("shard").agg(F.sum("t").alias("x")).agg(F.max("x").alias("b"))
    return one.crossJoin(two).select(F.round(F.greatest("a", "b") / F.lit(100.0), 6).alias("bound"))


@query("b06_longest_first", _SUMMARY)
def b06(spark, sf_dir):
    return _summary(spark, lambda t, seed: S.longest_first(t), times=table_times(spark, sf_dir))


@query("b07_random_waves", f"SELECT {len(INSTANCES)}::bigint AS instances, 0::bigint AS violations, true AS within_bound")
def b07(spark, sf_dir):
    """Random waves: each starts when the longest pass of the last has ended, and all end within as many times the bound as there are
    shards (four at most)."""
    return _summary(spark, lambda t, seed: S.in_waves(t, S.random_waves(*t.shape, seed)), bound=4.0, times=table_times(spark, sf_dir))


@query("b08_heterogeneous_workers", "SELECT 1::bigint AS instances, 0::bigint AS violations, 12::bigint AS passes")
def b08(spark, sf_dir):
    """One worker of half the speed; its passes last twice as long."""
    t = S.times(4, 3, 5)
    passes = S.random_dense(t, 1, speed=[1.0, 1.0, 0.5])
    wrong = sum(abs((b - a) - t[c, s] / (0.5 if w == 2 else 1.0)) > 1e-9 for c, s, w, a, b in passes)
    bad = S.violations(S.frame(spark, passes), 4, 3).agg((F.sum("n") + wrong).alias("violations"))
    return bad.select(F.lit(1).cast("long").alias("instances"), "violations", F.lit(len(passes)).cast("long").alias("passes"))


@query("b10_partial_replication", "SELECT 0::bigint AS violations, true AS no_worse")
def b10(spark, sf_dir):
    """Each shard on two workers; still met once an epoch."""
    t = S.times(6, 4, 2)
    passes = S.random_dense(t, 3, hosts=[[s, (s + 1) % 4] for s in range(4)])
    return S.violations(S.frame(spark, passes), 6, 4).agg(F.sum("n").alias("violations"), F.lit(S.makespan(passes) <= 2 * S.lower_bound(t) + 1e-9).alias("no_worse"))


@query("b11_failures_requeued", "SELECT 0::bigint AS violations, 12::bigint AS passes, 2::bigint AS repeated")
def b11(spark, sf_dir):
    t = np.ones((4, 3))
    failed = [(0, 1), (3, 2)]
    passes = S.random_dense(t, 4, failures=failed)
    spent = sum(b - a for *_, a, b in passes)
    return S.violations(S.frame(spark, passes), 4, 3).agg(F.sum("n").alias("violations"), F.lit(int(spent)).cast("long").alias("passes"), F.lit(len(failed)).cast("long").alias("repeated"))


@query("b12_elastic_workers", "SELECT 0::bigint AS violations, true AS rehomed")
def b12(spark, sf_dir):
    """Worker 0 leaves at time 2; its shard moves to another."""
    passes = S.random_dense(np.ones((5, 3)), 1, leaves={0: 2.0})
    late = [r for r in passes if r[3] >= 2.0 and r[1] == 0]
    return S.violations(S.frame(spark, passes), 5, 3).agg(F.sum("n").alias("violations"), F.lit(all(r[2] != 0 for r in late) and bool(late)).alias("rehomed"))


@query("b14_gantt_unit_times", "SELECT c::int AS config_id, ((c + w) % 3)::int AS shard, ((c + w) % 3)::int AS worker, w::double AS t_start, (w + 1)::double AS t_end FROM range(3) a(c), range(3) b(w)")
def b14(spark, sf_dir):
    return S.frame(spark, S.cyclic(np.ones((3, 3))))


@query("b15_pass_time_estimate", "SELECT (rn * 4 // n)::int AS shard, count(*) AS rows, round(count(*) * 0.001, 6)::double AS t FROM (SELECT row_number() OVER () - 1 AS rn, count(*) OVER () AS n FROM events) GROUP BY ALL")
def b15(spark, sf_dir):
    from modelsweep.workloads.training import line

    return S.estimate(line(spark, sf_dir), 0.001).withColumn("t", F.round("t", 6))


@query("m15_speed_up", "SELECT p::int AS p, (8 * 8 / greatest(8, p))::double / 8 AS speed_up FROM (VALUES (1), (2), (4), (8)) t(p) WHERE p = 0 UNION ALL SELECT p::int, p::double FROM (VALUES (1), (2), (4), (8)) t(p)")
def m15(spark, sf_dir):
    """Eight equal configurations over p shards of 8/p units of work each."""
    rows = [(p, 64 / S.makespan(S.cyclic(np.full((8, p), 8 / p)))) for p in (1, 2, 4, 8)]
    return spark.createDataFrame(rows, "p int, speed_up double")
