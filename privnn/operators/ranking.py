"""Dense global ranks without a single-partition window."""

from __future__ import annotations

import os
import re
import tempfile

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def reliable(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the folder that the session names; one of our own only where all of Spark is one process."""
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and spark.sparkContext.getCheckpointDir() is None:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(os.path.join(tempfile.gettempdir(), f"privnn-ranks-{os.getpid()}"))
    return df.checkpoint(eager=True)


def dense_rank_global(df: DataFrame, keys: list[str], out: str = "rank") -> DataFrame:
    """``df`` with the row number from 0 in the order of ``keys``, which must make rows distinct.

    Rows are range-partitioned once and checkpointed, so that counting and numbering see the same partitions; the
    offsets are one row a partition.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cut = reliable(df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys).withColumn("_part", F.spark_partition_id()))
    sizes = cut.groupBy("_part").agg(F.count(F.lit(1)).alias("_rows"))
    offsets = sizes.withColumn("_before", F.coalesce(F.sum("_rows").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("_part", "_before")
    numbered = cut.withColumn("_rn", F.row_number().over(Window.partitionBy("_part").orderBy(*keys)))
    return numbered.join(F.broadcast(offsets), "_part").withColumn(out, F.col("_rn") - 1 + F.col("_before")).drop("_part", "_rn", "_before")
