"""A batch data source of synthetic point clouds with skewed groups, for load tests of any size.

    register(spark)
    spark.read.format("skewed_cloud").option("rows", 10**6).option("clusters", 50).option("dims", 3).option("skew", 0.9).load()

Each partition is a function of its number and the seed, so a task that runs again makes the same rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "id long, vec array<double>, group string, seq long"


class Range(InputPartition):
    def __init__(self, first: int, end: int):
        super().__init__((first, end))


class CloudReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.clusters, self.dims = int(options.get("rows", 1000)), int(options.get("clusters", 10)), int(options.get("dims", 2))
        self.parts, self.skew, self.seed = int(options.get("partitions", 4)), float(options.get("skew", 0.8)), int(options.get("seed", 1))

    def partitions(self) -> list[InputPartition]:
        edges = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [Range(a, b) for a, b in zip(edges, edges[1:])]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        first, end = partition.value
        middle = np.random.default_rng(self.seed).random((self.clusters, self.dims)) * 1000
        for at in range(first, end, 10_000):
            rng = np.random.default_rng([self.seed, at])
            n = min(10_000, end - at)
            cluster = rng.integers(0, self.clusters, n)
            vec = np.round(middle[cluster] + rng.normal(0, 10, (n, self.dims)))
            # group 'a' prevails in even clusters, 'b' in odd ones
            group = np.where((rng.random(n) < self.skew) == (cluster % 2 == 0), "a", "b")
            ids = np.arange(at, at + n)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids), pa.array(list(vec), pa.list_(pa.float64())), pa.array(group.tolist(), pa.string()), pa.array(ids)], names=["id", "vec", "group", "seq"])


class SkewedCloud(DataSource):
    @classmethod
    def name(cls) -> str:
        return "skewed_cloud"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return CloudReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SkewedCloud)


def moved(points: DataFrame, rows: int = 5000, skew: float = 0.9, **options) -> DataFrame:
    """`points` (id, vec, middle) as a cloud: each moved by the row of the source that its id modulo `rows` names, with group 'a' at
    `middle` or above in the first coordinate and 'b' below, the other way round for a share of 1 - `skew` of the ids."""
    spark = points.sparkSession
    register(spark)
    reader = spark.read.format("skewed_cloud").option("rows", rows)
    for name, value in options.items():
        reader = reader.option(name, value)
    steps = reader.load().select(F.col("id").alias("_row"), F.col("vec").alias("_step"))
    met = points.join(F.broadcast(steps), F.pmod("id", F.lit(rows)) == F.col("_row"))  # `rows` rows, asked for
    vec = F.transform("vec", lambda x, i: x + F.coalesce(F.get("_step", i), F.lit(0.0)))
    cloud = met.select("id", vec.alias("vec"), "middle")
    above = (F.col("vec")[0] >= F.col("middle")) == (F.pmod("id", F.lit(10)) < F.lit(round(10 * skew)))
    return cloud.select("id", "vec", F.when(above, "a").otherwise("b").alias("group"), F.col("id").alias("seq"), "middle")
