"""Versioned, immutable index directories for periodic rebuilds."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import matrix as layout
from .buckets import BucketIndex


def publish(index: BucketIndex, path: str, version: int, blocks: int = 8) -> None:
    """Write one version: matrix by row block, root beside it, and the version's numbers last, as the commit mark.

    A committed version is never written again; what a failed attempt has left is replaced.
    """
    base = f"{path}/version={version}"
    spark = index.matrix.sparkSession
    done = spark._jvm.org.apache.hadoop.fs.Path(f"{base}/done/_SUCCESS")
    if done.getFileSystem(spark._jsc.hadoopConfiguration()).exists(done):
        raise ValueError(f"version {version} is there already")
    layout.write(index.matrix, f"{base}/matrix", blocks)
    index.root.coalesce(1).write.mode("overwrite").parquet(f"{base}/root")
    spark.createDataFrame([(index.kind, index.n, index.t)], "kind string, n long, t long").coalesce(1).write.mode("overwrite").parquet(f"{base}/done")


def load(spark: SparkSession, path: str, version: int) -> BucketIndex:
    base = f"{path}/version={version}"
    kind, n, t = spark.read.parquet(f"{base}/done").first()
    return BucketIndex(kind, n, t, spark.read.parquet(f"{base}/root"), spark.read.parquet(f"{base}/matrix").drop("row_block"))


def versions(spark: SparkSession, path: str) -> DataFrame:
    """(version, kind, n, t) of the committed versions."""
    return spark.read.option("basePath", path).parquet(f"{path}/version=*/done").select(F.col("version").cast("int").alias("version"), "kind", "n", "t")
