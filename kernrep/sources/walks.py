"""A data source of synthetic random walks for scale runs: ``spark.read.format("walks")`` after register().

Options: rows, m, seed, partitions. Row i depends on (seed, i) only, so any number of partitions gives the same series.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Range(InputPartition):
    def __init__(self, start: int, end: int):
        super().__init__((start, end))
        self.start, self.end = start, end


class WalkReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.m = int(options.get("rows", 1000)), int(options.get("m", 64))
        self.seed, self.parts = int(options.get("seed", 0)), int(options.get("partitions", 8))

    def partitions(self):
        cuts = np.linspace(0, self.rows, self.parts + 1).astype(int).tolist()
        return [Range(a, b) for a, b in zip(cuts, cuts[1:]) if b > a]

    def read(self, partition):
        from kernrep.operators.blocks import lists

        for i in range(partition.start, partition.end, 1024):
            ids = np.arange(i, min(partition.end, i + 1024))
            x = np.stack([np.random.default_rng([self.seed, int(j)]).standard_normal(self.m) for j in ids]).cumsum(1)
            yield pa.RecordBatch.from_arrays([pa.array(ids), lists(x), pa.array((ids % 5).astype(np.int32))], names=["series_id", "values", "label"])


class WalkSource(DataSource):
    @classmethod
    def name(cls):
        return "walks"

    def schema(self):
        return "series_id long, values array<double>, label int"

    def reader(self, schema):
        return WalkReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WalkSource)


def walks(spark: SparkSession, rows: int, m: int = 64, seed: int = 0, partitions: int = 8) -> DataFrame:
    register(spark)
    return spark.read.format("walks").option("rows", rows).option("m", m).option("seed", seed).option("partitions", partitions).load()
