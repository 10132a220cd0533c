"""Cost, accuracy and disclosure measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.poi import SIDE


def comm(spark, rows: list[tuple[str, int, int, int, int]]) -> DataFrame:
    """(method, k, r, s, m, request_bits, root_bits, reply_bits, total_bits) from (method, k, r, s, m).

    The root costs 64 bits an entry for runs along the curve (``hb``), 128 for rectangles, and one number for grids.
    """
    df = spark.createDataFrame(rows, "method string, k int, r long, s long, m long")
    root = F.when(F.col("method") == "hb", F.col("s") * 64).when(F.col("method") == "gx", F.lit(64)).otherwise(F.col("s") * 128).cast("long")
    out = df.withColumn("request_bits", F.col("k") * F.col("s")).withColumn("root_bits", root).withColumn("reply_bits", F.col("k") * F.col("m") * F.col("r"))
    return out.withColumn("total_bits", F.col("request_bits") + F.col("root_bits") + F.col("reply_bits"))


def error(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """(query_id, error): (distance got - distance of the true nearest) / side of the space."""
    both = answers.select("query_id", F.col("d2").alias("a")).join(truth.select("query_id", F.col("d2").alias("t")), "query_id")
    return both.select("query_id", ((F.sqrt(F.col("a").cast("double")) - F.sqrt(F.col("t").cast("double"))) / SIDE).alias("error"))


def error_summary(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """(queries, exact, exact_rate, mean_error, worst_error)."""
    both = answers.select("query_id", F.col("d2").alias("a")).join(truth.select("query_id", F.col("d2").alias("t")), "query_id")
    e = (F.sqrt(F.col("a").cast("double")) - F.sqrt(F.col("t").cast("double"))) / SIDE
    hit = (F.col("a") == F.col("t")).cast("long")
    return both.agg(F.count(F.lit(1)).alias("queries"), F.sum(hit).alias("exact"), F.avg(hit).alias("exact_rate"), F.avg(e).alias("mean_error"), F.max(e).alias("worst_error"))


def disclosed(contents: DataFrame, columns: DataFrame) -> DataFrame:
    """(query_id, raw, distinct) POIs in the fetched column; contents(col, poi_id), columns(query_id, col)."""
    per = contents.groupBy("col").agg(F.count("poi_id").alias("raw"), F.countDistinct("poi_id").alias("distinct"))
    return columns.join(per, "col", "left").select("query_id", F.coalesce("raw", F.lit(0)).alias("raw"), F.coalesce("distinct", F.lit(0)).alias("distinct"))


def whole_transfer(spark, rows: list[tuple[str, int, int]]) -> DataFrame:
    """(poi_set, n, m, bits): handing over everything, the yardstick of any fetch."""
    return spark.createDataFrame(rows, "poi_set string, n long, m long").withColumn("bits", F.col("n") * F.col("m"))


def fit_power(df: DataFrame, x: str, y: str, by: list[str]) -> DataFrame:
    """(by.., slope) of log y over log x: the power with which a cost grows."""
    return df.groupBy(*by).agg(F.regr_slope(F.log(F.col(y).cast("double")), F.log(F.col(x).cast("double"))).alias("slope"))
