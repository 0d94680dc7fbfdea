"""A planted network as a data source: every snapshot is a partition that its reader draws."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PlantedSource(DataSource):
    """``spark.read.format("planted_network")`` with nodes, groups, steps, p_in, p_out and seed."""

    @classmethod
    def name(cls) -> str:
        return "planted_network"

    def schema(self) -> str:
        return "t int, src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader(self.options)


class PlantedReader(DataSourceReader):
    def __init__(self, options: dict):
        self.nodes, self.groups, self.steps = (int(options.get(k, v)) for k, v in (("nodes", 128), ("groups", 4), ("steps", 10)))
        self.p_in, self.p_out, self.seed = float(options.get("p_in", 0.4)), float(options.get("p_out", 0.03)), options.get("seed", "1")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(t) for t in range(self.steps)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        t = partition.value
        for a in range(self.nodes):
            for b in range(a + 1, self.nodes):
                draw = int(md5(f"{self.seed}|{t}|{a}|{b}".encode()).hexdigest()[:8], 16) / 2**32
                if draw < (self.p_in if a % self.groups == b % self.groups else self.p_out):
                    yield t, a, b
