"""A data source of uniform facts: format 'uniform_cube', options rows, cards, seed, partitions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class UniformPart(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class UniformReader(DataSourceReader):
    STEP = 100_000

    def __init__(self, options: dict):
        self.rows, self.seed = int(options.get("rows", 1000)), int(options.get("seed", 1))
        self.cards = [int(c) for c in options.get("cards", "2,2").split(",")]
        self.n = max(1, int(options.get("partitions", 4)))

    def partitions(self):
        cuts = [self.rows * k // self.n for k in range(self.n + 1)]
        return [UniformPart(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def read(self, partition: UniformPart) -> Iterator[pa.RecordBatch]:
        """Values by a mix of row number, dimension and seed: the same however rows are split."""
        for a in range(partition.start, partition.end, self.STEP):
            row = np.arange(a, min(a + self.STEP, partition.end), dtype=np.uint64)
            columns = []
            for i, c in enumerate(self.cards):
                x = (row + np.uint64((self.seed * 1_000_003 + i + 1) * 0x9E3779B97F4A7C15 % (1 << 64))) * np.uint64(0xBF58476D1CE4E5B9)
                x = (x ^ (x >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
                columns.append(pa.array(((x ^ (x >> np.uint64(29))) % np.uint64(c)).astype(np.int32)))
            yield pa.RecordBatch.from_arrays(columns, [f"x{i}" for i in range(len(self.cards))])


class UniformCube(DataSource):
    @classmethod
    def name(cls):
        return "uniform_cube"

    def schema(self):
        return ", ".join(f"x{i} int" for i, _ in enumerate(self.options.get("cards", "2,2").split(",")))

    def reader(self, schema):
        return UniformReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(UniformCube)
