"""Plain, non-private nearest neighbours: brute force for small inputs, grid rings at scale."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import cell_expr, dist2
from ..sources.poi import SIDE

BROADCAST_QUERIES = 100_000
PAIRS = 1_000_000  # pairs of a query and a POI that are all compared


def _ranked(pairs: DataFrame, i: int) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy("d2", "poi_id")
    return pairs.withColumn("i", F.row_number().over(w)).where(F.col("i") <= i)


def nn_brute(pois: DataFrame, queries: DataFrame, i: int = 1) -> DataFrame:
    """(query_id, i, poi_id, d2), i from 1: every query against all POIs. The stated query set is broadcast, under a bound.

    Beyond PAIRS pairs cells that cannot hold an answer are left out, with the same result.
    """
    asked = queries.count()
    if asked > BROADCAST_QUERIES or asked * pois.count() > PAIRS:
        return nn_pruned(pois, queries, i)
    pairs = pois.crossJoin(F.broadcast(queries.withColumnsRenamed({"qx": "ux", "qy": "uy"})))
    pairs = pairs.select("query_id", "poi_id", dist2(F.col("qx"), F.col("qy"), F.col("ux"), F.col("uy")).alias("d2"))
    if i == 1:
        best = pairs.groupBy("query_id").agg(F.min(F.struct("d2", "poi_id")).alias("b"))
        return best.select("query_id", F.lit(1).alias("i"), "b.poi_id", "b.d2")
    return _ranked(pairs, i).select("query_id", "i", "poi_id", "d2")


def nn_pruned(pois: DataFrame, queries: DataFrame, i: int = 1, per_cell: int = 8) -> DataFrame:
    """The same by an equi-join on grid cells: ring after ring of cells, until the ring lies beyond the i-th distance.

    A query leaves as soon as its i-th distance is at most the distance to the border of its ring, so most need one or
    two rounds; rounds double the ring, and the last one covers the whole grid.
    """
    n = max(1, pois.count())
    g = max(1, int((n / per_cell) ** 0.5))
    width = SIDE // g
    cells = pois.select("poi_id", "qx", "qy", F.expr(cell_expr("qx", str(g))).alias("cx"), F.expr(cell_expr("qy", str(g))).alias("cy"))
    left = queries.select("query_id", F.col("qx").alias("ux"), F.col("qy").alias("uy"))
    left = left.withColumn("ax", F.expr(cell_expr("ux", str(g)))).withColumn("ay", F.expr(cell_expr("uy", str(g))))
    done, ring = None, 1
    from .ranking import reliable

    while True:
        span = lambda c: F.explode(F.sequence(F.greatest(F.col(c) - ring, F.lit(0)), F.least(F.col(c) + ring, F.lit(g - 1))))  # noqa: E731,B023
        wide = left.withColumn("cx", span("ax")).withColumn("cy", span("ay"))
        pairs = wide.join(cells, ["cx", "cy"]).select("query_id", "poi_id", dist2(F.col("qx"), F.col("qy"), F.col("ux"), F.col("uy")).alias("d2"))
        best = _ranked(pairs, i)
        safe = F.lit(ring * (width - 1)).cast("long")
        full = best.groupBy("query_id").agg(F.max("i").alias("k"), F.max("d2").alias("far")).where((F.col("k") == i) & (F.col("far") <= safe * safe) | F.lit(ring >= g))
        got = reliable(best.join(full.select("query_id"), "query_id", "left_semi").select("query_id", "i", "poi_id", "d2"))
        done = got if done is None else done.unionByName(got)
        left = reliable(left.join(got.select("query_id").distinct(), "query_id", "left_anti"))
        if ring >= g or left.isEmpty():
            return done
        ring = min(2 * ring, g)
