"""A Python data source: the passes of a cyclic schedule as a table, a partition a configuration."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PassReader(DataSourceReader):
    def __init__(self, options):
        self.k, self.p, self.e = (int(options[n]) for n in ("configs", "shards", "epochs"))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(c) for c in range(self.k)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        m = max(self.k, self.p)
        for e in range(self.e):
            for h in range(m):
                if (s := (partition.value + h) % m) < self.p:
                    yield partition.value, e, h, s


class PassSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "passes"

    def schema(self) -> str:
        return "config_id int, epoch int, hop int, shard int"

    def reader(self, schema) -> PassReader:
        return PassReader(self.options)
