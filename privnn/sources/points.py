"""Synthetic points as a PySpark data source: format 'points' with options kind
(uniform or cluster), n, d, seed and parts. Each partition draws its own rows."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


@dataclass
class Range(InputPartition):
    start: int
    end: int


class PointsReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.kind, self.n, self.d = options.get("kind", "uniform"), int(options.get("n", 1000)), int(options.get("d", 2))
        self.seed, self.parts = int(options.get("seed", 1)), int(options.get("parts", 8))

    def partitions(self) -> list[Range]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [Range(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if b > a] or [Range(0, 0)]

    def read(self, part: Range):
        import numpy as np

        centres = np.random.default_rng(self.seed).uniform(size=(16, self.d))
        for a in range(part.start, part.end, 10_000):
            n = min(10_000, part.end - a)
            rng = np.random.default_rng([self.seed, a])
            v = rng.uniform(size=(n, self.d)) if self.kind == "uniform" else np.clip(centres[rng.integers(0, 16, n)] + rng.normal(0, 0.03, (n, self.d)), 0, 1)
            v = np.floor(v * 1e9)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(a, a + n)), pa.ListArray.from_arrays(pa.array(np.arange(0, v.size + 1, self.d, dtype=np.int32)), pa.array(v.ravel()))], names=["pid", "vec"])


class PointsSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "points"

    def schema(self) -> str:
        return "pid long, vec array<double>"

    def reader(self, schema) -> PointsReader:
        return PointsReader(dict(self.options))


def synthetic(spark: SparkSession, kind: str = "uniform", n: int = 1000, d: int = 2, seed: int = 1) -> DataFrame:
    spark.dataSource.register(PointsSource)
    return spark.read.format("points").options(kind=kind, n=n, d=d, seed=seed).load()
