"""A data source of generated nodes: `spark.read.format("generated_graph")` after `register`."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Span(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


def draw(k: int, *parts: object) -> int:
    """A number below k from the md5 of the parts; DuckDB computes the same."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) % k


class GeneratedReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.n = int(options.get("nodes", 1000))
        self.attrs, self.labels = int(options.get("attrs", 5)), int(options.get("labels", 100))
        self.consts, self.parts, self.seed = int(options.get("consts", 200)), int(options.get("partitions", 8)), options.get("seed", "1")

    def partitions(self) -> list[InputPartition]:
        step = max(1, -(-self.n // self.parts))
        return [Span(i, min(i + step, self.n)) for i in range(0, self.n, step)]

    def read(self, partition: Span) -> Iterator[tuple]:
        for i in range(partition.low, partition.high):
            label, first = f"L{draw(self.labels, i, 'label', self.seed)}", draw(self.labels, i, "attr", self.seed)
            for j in range(self.attrs):
                yield f"g:{i}", label, f"A{(first + j) % self.labels}", str(draw(self.consts, i, j, self.seed))


class GeneratedGraph(DataSource):
    """Options: nodes, attrs (a node), labels (also the alphabet of attributes), consts, partitions, seed."""

    @classmethod
    def name(cls) -> str:
        return "generated_graph"

    def schema(self) -> str:
        return "nid string, label string, attr string, value string"

    def reader(self, schema) -> GeneratedReader:
        return GeneratedReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(GeneratedGraph)
