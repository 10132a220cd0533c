"""A Spark data source of seeded synthetic POIs, uniform or Gaussian; partitions are ranges of ids."""

from __future__ import annotations

import sys

from pyspark import cloudpickle
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "poi_id long, qx long, qy long"
# planning workers do not get the driver's module path, so this module travels with the source
cloudpickle.register_pickle_by_value(sys.modules[__name__])


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.kind, self.n = options.get("kind", "uniform"), int(options.get("n", 1000))
        self.seed, self.parts = int(options.get("seed", 42)), int(options.get("partitions", 4))

    def partitions(self):
        step = -(-self.n // self.parts) or 1
        return [_Range(lo, min(self.n, lo + step)) for lo in range(0, self.n, step)] or [_Range(0, 0)]

    def read(self, part):
        import numpy as np

        side, block = 2**31 - 1, 4096
        # numbers come from blocks of ids, so the rows do not depend on the partitioning
        for b in range(part.lo // block, -(-part.hi // block)):
            rng = np.random.default_rng((self.seed, b))
            xy = rng.random((block, 2)) if self.kind == "uniform" else np.clip(rng.normal(0.5, 0.125, (block, 2)), 0, 1)
            q = 1 + (xy * (side - 1)).astype(np.int64)
            for i in range(max(part.lo, b * block), min(part.hi, (b + 1) * block)):
                yield i, int(q[i - b * block, 0]), int(q[i - b * block, 1])


class SyntheticPois(DataSource):
    """Options: kind (uniform, gauss), n, seed, partitions."""

    @classmethod
    def name(cls):
        return "synthetic_pois"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options)


def synthetic(spark: SparkSession, kind: str, n: int, seed: int = 42, partitions: int = 4):
    spark.dataSource.register(SyntheticPois)
    return spark.read.format("synthetic_pois").option("kind", kind).option("n", n).option("seed", seed).option("partitions", partitions).load()
