"""O-03: synthetic points, a mixture of Gaussian clusters and uniform noise, as a Spark data source and as expressions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def mixture(spark: SparkSession, rows: int, attrs: int, seed: int, *, bins: int = 20, uniform: float = 0.3, clusters: int = 4, partitions: int | None = None) -> DataFrame:
    """Codes ``a1..an`` of generated points, made by expressions in the JVM from random streams that depend on the seed
    and the partition only."""
    ids = spark.range(0, rows, 1, partitions or max(1, rows // 250_000 + 1))
    cluster = F.floor(F.rand(seed) * clusters)
    base = ids.select(F.when(F.rand(seed + 1) < uniform, -1).otherwise(cluster).cast("int").alias("_c"))
    made = []
    for a in range(attrs):
        center = (F.pmod(F.hash(F.lit(seed), F.lit(a), "_c"), F.lit(1000)) / 1000.0) * 0.6 + 0.2
        x = F.when(F.col("_c") < 0, F.rand(seed + 2 + 2 * a)).otherwise(center + 0.08 * F.randn(seed + 3 + 2 * a))
        made.append((F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor(x * bins))) + 1).cast("int").alias(f"a{a + 1}"))
    return base.select(*made)


class MixtureSource(DataSource):
    """``spark.dataSource.register(MixtureSource)``, then ``format('mixture')`` with options rows, attrs, seed, uniform, partitions."""

    @classmethod
    def name(cls) -> str:
        return "mixture"

    def schema(self) -> str:
        return ", ".join(f"a{i + 1} double" for i in range(int(self.options.get("attrs", 10))))

    def reader(self, schema) -> MixtureReader:
        return MixtureReader(dict(self.options))


class MixtureReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.attrs = int(options.get("rows", 1000)), int(options.get("attrs", 10))
        self.seed, self.uniform, self.parts = int(options.get("seed", 1)), float(options.get("uniform", 0.3)), int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition):
        import numpy as np
        import pyarrow as pa

        count = self.rows // self.parts + (partition.value < self.rows % self.parts)
        centers = np.random.default_rng(self.seed).uniform(0.2, 0.8, (4, self.attrs))
        rng = np.random.default_rng([self.seed, partition.value])
        for start in range(0, count, 10_000):
            n = min(10_000, count - start)
            points = rng.normal(centers[rng.integers(0, 4, n)], 0.08)
            noise = rng.random(n) < self.uniform
            points[noise] = rng.random((int(noise.sum()), self.attrs))
            yield pa.RecordBatch.from_arrays([pa.array(points[:, i]) for i in range(self.attrs)], names=[f"a{i + 1}" for i in range(self.attrs)])
