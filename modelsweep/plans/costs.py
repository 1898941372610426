"""Closed-form costs of each strategy as one relation. k configurations, p shards, E epochs, m model GB, d data GB, n rows, b batch."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: strategy -> (network GB, storage GB, memory GB a worker, makespan in shard passes); expressions over the columns.
FORMULAS = {
    "rotation": ("k * p * m * e", "d", "d / p + m", "e * greatest(k, p)"),
    "epoch averaging": ("2 * k * p * m * e", "d", "d / p + m", "e * k * c"),
    "step sync central": ("2 * k * p * m * batches * e", "d", "d / p + m", "e * k * c"),
    "step sync ring": ("2 * k * (p - 1) * m * batches * e", "d", "d / p + m", "e * k * c"),
    "task parallel replicated": ("(p - 1) * d", "p * d", "d + m", "e * p * ceil(k / p)"),
    "task parallel remote": ("k * d * e", "d", "m", "e * p * ceil(k / p)"),
    "sequential": ("0", "d", "d + m", "e * k * p"),
}


def predict(settings: DataFrame) -> DataFrame:
    """settings (k, p, e, m, d, n, b, c) x strategies: network_gb, storage_gb, memory_gb, makespan, utilisation, throughput."""
    base = settings.withColumn("batches", F.expr("ceil(n / (p * b))"))
    out = None
    for name, (net, disk, mem, span) in FORMULAS.items():
        part = base.select("k", "p", "e", F.lit(name).alias("strategy"), F.expr(f"cast({net} AS double)").alias("network_gb"), F.expr(f"cast({disk} AS double)").alias("storage_gb"), F.expr(f"cast({mem} AS double)").alias("memory_gb"), F.expr(f"cast({span} AS double)").alias("makespan"))
        out = part if out is None else out.unionByName(part)
    return out.withColumn("utilisation", F.when(F.col("strategy") == "rotation", F.col("k") * F.col("p") * F.col("e") / (F.col("p") * F.col("makespan")))).withColumn("throughput", F.col("k") * F.col("e") / F.col("makespan"))


def observed_bytes(log: DataFrame) -> DataFrame:
    """What a run's passes really read and wrote (their log counts it), and how many there were."""
    return log.agg(F.sum("bytes").alias("bytes"), F.count(F.lit(1)).alias("passes"))


def frontier(t: DataFrame, key: str, costs: list[str]) -> DataFrame:
    """Rows that no other row beats in all costs (lower is better)."""
    no_worse = " AND ".join(f"o.{c} <= s.{c}" for c in costs)
    better = " OR ".join(f"o.{c} < s.{c}" for c in costs)
    return t.alias("s").join(t.alias("o"), F.expr(f"{no_worse} AND ({better})"), "left_anti")


def interruptions(passes: int, hours: float, rate: float, seed: int, restart: str) -> float:
    """Hours of work with interruptions: rotation repeats a pass, a gang repeats its epoch. Deterministic simulation."""
    from modelsweep.search.procedures import uniform

    total, unit = 0.0, passes if restart == "epoch" else 1
    for u in range(-(-passes // unit)):
        tries = 0
        while tries < 50 and any(uniform(seed, u * 1000 + tries * 100 + i, restart) < rate for i in range(unit)):
            total += hours * unit
            tries += 1
        total += hours * unit
    return total


def rent(profile: DataFrame, prices: DataFrame) -> DataFrame:
    """profile (strategy, hours, mem_gb) x prices (offer, price_per_hour, max_hours, mem_gb_cap): cost, pieces, and whether it fits."""
    both = profile.crossJoin(F.broadcast(prices))
    return both.withColumn("fits", F.col("mem_gb") <= F.col("mem_gb_cap")).withColumn("pieces", F.ceil(F.col("hours") / F.col("max_hours"))).withColumn("cost", F.round(F.col("hours") * F.col("price_per_hour"), 6))
