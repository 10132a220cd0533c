"""Layout of bits and objects as a matrix, column by column, and how a matrix is stored."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ranking import dense_rank_global


def shape_of(n: int, rows: int | None = None) -> tuple[int, int]:
    r = rows or (math.isqrt(max(0, n - 1)) + 1 if n else 1)
    return r, -(-n // r)


def layout(df: DataFrame, n: int, rows: int | None = None, idx: str = "idx") -> DataFrame:
    """``df`` with ``row`` and ``col`` from 1; the 1-based index runs down the columns."""
    r, _ = shape_of(n, rows)
    return df.withColumn("row", F.expr(f"cast(({idx} - 1) % {r} + 1 as int)")).withColumn("col", F.expr(f"cast(({idx} - 1) div {r} + 1 as int)"))


def from_objects(df: DataFrame, key: str, n: int, rows: int | None = None) -> DataFrame:
    """(row, col, obj, key) from 0, in the order of ``key``."""
    r, _ = shape_of(n, rows)
    ranked = dense_rank_global(df, [key])
    return ranked.select(F.expr(f"cast(rank % {r} as int)").alias("row"), F.expr(f"cast(rank div {r} as int)").alias("col"), "obj", key)


def reshape(matrix: DataFrame, old_rows: int, rows: int) -> DataFrame:
    """The same objects in another number of rows."""
    at = f"(col * {old_rows} + row)"
    keep = [c for c in matrix.columns if c not in ("row", "col")]
    return matrix.select(F.expr(f"cast({at} % {rows} as int)").alias("row"), F.expr(f"cast({at} div {rows} as int)").alias("col"), *keep)


def ones(obj: str = "obj"):
    """Number of 1 bits of an object of any whole number of bytes, four at a time."""
    word = lambda i: F.conv(F.hex(F.substring(F.col(obj), i, F.lit(4))), 16, 10).cast("long")
    places = F.sequence(F.lit(1), F.greatest(F.octet_length(obj), F.lit(1)), F.lit(4))
    return F.aggregate(places, F.lit(0).cast("long"), lambda s, i: s + F.coalesce(F.bit_count(word(i)), F.lit(0)).cast("long"))


def write(matrix: DataFrame, path: str, blocks: int) -> None:
    """Parquet by row block, sorted by row and column: a product reads whole rows in one task."""
    matrix.withColumn("row_block", F.col("row") % blocks).repartition("row_block").sortWithinPartitions("row", "col").write.mode("overwrite").partitionBy("row_block").parquet(path)
