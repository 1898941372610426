"""Memory decisions: where shards, views and states are held."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEVELS = {"memory": StorageLevel.MEMORY_AND_DISK, "serialized": StorageLevel.MEMORY_AND_DISK, "disk": StorageLevel.DISK_ONLY}


def choose(sizes: DataFrame, budget_gb: float, task_gb: float = 2.0) -> DataFrame:
    """sizes (layer, gb) -> level, partitions, plan: two neighbouring layers must fit, else the view goes to disk, else passes are fused."""
    level = F.expr(f"CASE WHEN gb <= {budget_gb} * 0.4 THEN 'memory' WHEN gb <= {budget_gb} * 0.8 THEN 'serialized' ELSE 'disk' END")
    plan = F.expr(f"CASE WHEN gb > {budget_gb} * 50 THEN 'fused' ELSE 'view' END")
    return sizes.withColumn("level", level).withColumn("partitions", F.greatest(F.lit(1), F.ceil(F.col("gb") / task_gb))).withColumn("plan", plan)


class Manager:
    """Places objects (name, gb, next_use) by next use: memory, then local disk, then remote."""

    def __init__(self, memory_gb: float, disk_gb: float):
        self.memory, self.disk = memory_gb, disk_gb

    def place(self, objects: list[tuple[str, float, int]]) -> list[tuple[str, str]]:
        memory, disk, out = self.memory, self.disk, []
        for name, gb, _ in sorted(objects, key=lambda o: (o[2], o[0])):
            if gb <= memory:
                memory -= gb
                out.append((name, "memory"))
            elif gb <= disk:
                disk -= gb
                out.append((name, "disk"))
            else:
                out.append((name, "remote"))
        return out
