"""Horizontal partitions of a matrix, by rows or balanced by their 1 bits."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .matrix import ones


def row_weights(matrix: DataFrame) -> DataFrame:
    """(row, ones): 1 bits of each row over all bit planes; zeros cost nothing."""
    return matrix.groupBy("row").agg(F.sum(ones("obj")).alias("ones"))


def partition_rows(matrix: DataFrame, parts: int, weight: str = "rows") -> DataFrame:
    """(row, ones, part): rows cut in order into ``parts``, equal in rows or in 1 bits. Rows number at most sqrt n."""
    w = row_weights(matrix)
    order = Window.orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    size = F.lit(1).cast("long") if weight == "rows" else F.col("ones")
    run = w.withColumn("_before", F.coalesce(F.sum(size).over(order), F.lit(0))).crossJoin(w.agg(F.sum(size).alias("_all")))
    return run.select("row", "ones", F.least(F.lit(parts - 1), F.expr(f"cast(_before * {parts} div greatest(_all, 1) as int)")).alias("part"))


def balance(cut: DataFrame) -> DataFrame:
    """(parts, total, largest, speedup): work over the largest part's work is the speed-up that the cut allows."""
    per = cut.groupBy("part").agg(F.sum("ones").alias("w"))
    return per.agg(F.count(F.lit(1)).alias("parts"), F.sum("w").cast("long").alias("total"), F.max("w").cast("long").alias("largest")).withColumn("speedup", F.col("total") / F.col("largest"))
