"""A Python data source of synthetic vectors: ``spark.read.format("hard_vectors")``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from sketchnn.functions.vectors import normalise, scale


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _HardReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.d = int(options.get("n", 1000)), int(options.get("d", 32))
        self.c, self.u, self.seed = float(options.get("c", 4.0)), float(options.get("u", 1.0)), int(options.get("seed", 42))
        self.parts = max(1, int(options.get("partitions", 4)))

    def partitions(self) -> list[InputPartition]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import numpy as np

        for i in range(partition.start, partition.end):
            v = np.random.default_rng((self.seed, i)).standard_normal(self.d)
            v *= (self.u if i == 0 else (self.c + 0.01) * self.u) / np.sqrt((v * v).sum())
            yield i, v.tolist()


class HardVectors(DataSource):
    """Point 0 at distance u of the origin, all others at (c + 0.01) u, in directions that depend on seed and id only.

    Options: n, d, c, u, seed, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "hard_vectors"

    def schema(self) -> str:
        return "id long, vec array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _HardReader(self.options)


def harden(vectors: DataFrame, c: float = 4.0, u: float = 1.0) -> DataFrame:
    """The same geometry in the directions of ``vectors(id, vec)``: the row of the least id at distance u of the origin, all others at (c + 0.01) u. A zero vector has no direction and stays."""
    least = vectors.agg(F.min("id").alias("_least"))
    wanted = F.when(F.col("id") == F.col("_least"), F.lit(u)).otherwise(F.lit((c + 0.01) * u))
    return vectors.join(F.broadcast(least)).select("id", scale(normalise(F.col("vec")), wanted).alias("vec"))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(HardVectors)
