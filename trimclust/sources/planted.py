"""A data source of planted mixtures: spark.read.format("planted_mixture").option("n", ...)."""

from __future__ import annotations

import math

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.draw import unit_value
from .workloads import SIDE, generating_centres


class PlantedMixture(DataSource):
    @classmethod
    def name(cls) -> str:
        return "planted_mixture"

    def schema(self) -> str:
        return "point_id long, features array<double>, weight double, planted boolean"

    def reader(self, schema) -> DataSourceReader:
        return _Reader({k: int(v) for k, v in self.options.items() if k in ("n", "k", "d", "z", "seed", "partitions")})


class _Reader(DataSourceReader):
    def __init__(self, o: dict[str, int]):
        self.n, self.k, self.d, self.z = o.get("n", 1000), o.get("k", 10), o.get("d", 2), o.get("z", 25)
        self.seed, self.parts = o.get("seed", 0), o.get("partitions", 4)

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        c = generating_centres(self.k, self.d, self.seed).coords
        for i in range(partition.value, self.n, self.parts):
            stray = i >= self.n - self.z
            x = []
            for j in range(self.d):
                r, a = (unit_value("offset", i, j, self.seed, t) for t in "ra")
                v = SIDE * unit_value("stray", i, j, self.seed) if stray else c[i % self.k, j] + math.sqrt(-2 * math.log(r)) * math.cos(2 * math.pi * a)
                x.append(float(round(1000 * v)))
            yield i, x, 1.0, stray


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PlantedMixture)
