"""A data source of made lineage edges, for load tests without tables: ``spark.read.format("lineage_synthetic")``.

Options: ``rows`` (in all), ``partitions``, ``nodes``, ``skew`` (the share of edges that leave node 0). Every
partition makes its rows from its number alone, so a lost task makes the same ones again."""

from __future__ import annotations

import random
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "proc bigint, src bigint, dst bigint, qi int, category string"
_BATCH = 10_000


class SyntheticEdges(DataSource):
    @classmethod
    def name(cls) -> str:
        return "lineage_synthetic"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))
        self.nodes, self.skew = int(options.get("nodes", 100)), float(options.get("skew", 0.1))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        k = partition.value
        r, left = random.Random(k), self.rows * (k + 1) // self.parts - self.rows * k // self.parts
        first = self.rows * k // self.parts
        names = ["proc", "src", "dst", "qi", "category"]
        while left:
            n = min(left, _BATCH)
            src = [0 if r.random() < self.skew else r.randrange(self.nodes) for _ in range(n)]
            columns = [list(range(first, first + n)), src, [r.randrange(self.nodes) for _ in range(n)], [r.choice((1, 1, 1, 2, 3)) for _ in range(n)], [r.choice(("copy", "copy", "function", "aggregate")) for _ in range(n)]]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string()), strict=True)], names=names)
            first, left = first + n, left - n


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticEdges)
