"""The baseline with a trusted anonymizer: K users along the Hilbert curve share one region."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import dist2
from . import voronoi
from .buckets import with_key
from .ranking import dense_rank_global, reliable


def runs(users: DataFrame, k: int) -> DataFrame:
    """``users`` with ``run``: consecutive groups of K by key, the last one taking the remainder."""
    ranked = dense_rank_global(with_key(users), ["hkey", "user_id"])
    n = F.broadcast(ranked.agg(F.count(F.lit(1)).alias("_n")))  # not of the users, who would be chosen once more
    return ranked.crossJoin(n).withColumn("run", F.least(F.expr(f"rank div {k}"), F.greatest(F.expr(f"_n div {k}") - 1, F.lit(0))).cast("int")).drop("_n", "rank", "hkey")


def regions(users: DataFrame, k: int) -> DataFrame:
    """(run, xlo, ylo, xhi, yhi, members): the box of each run; every member gets the same."""
    box = [f(c).alias(c[1] + e) for c in ("qx", "qy") for f, e in ((F.min, "lo"), (F.max, "hi"))]
    return runs(users, k).groupBy("run").agg(*box, F.sort_array(F.collect_list("user_id")).alias("members"))


def candidates(boxes: DataFrame, pois: DataFrame) -> DataFrame:
    """(run, poi_id, qx, qy): every POI that is nearest to some point of the region; what the server must send."""
    wide = boxes.select("run", *[(F.col(c) + d).cast("double").alias(c) for c, d in (("xlo", -0.5), ("ylo", -0.5), ("xhi", 0.5), ("yhi", 0.5))])
    own = voronoi.owners(reliable(wide), pois, ["run"])  # regions are read several times
    return own.select("run", "qx", "qy").join(pois, ["qx", "qy"]).select("run", "poi_id", "qx", "qy")


def answer(found: DataFrame, askers: DataFrame) -> DataFrame:
    """(user_id, poi_id, d2): the anonymizer's filter, from candidates to each asker's (user_id, run, qx, qy) own nearest."""
    pairs = askers.select("user_id", "run", F.col("qx").alias("ux"), F.col("qy").alias("uy")).join(found, "run")
    best = pairs.groupBy("user_id").agg(F.min(F.struct(dist2(F.col("qx"), F.col("qy"), F.col("ux"), F.col("uy")).alias("d2"), F.col("poi_id"))).alias("b"))
    return best.select("user_id", "b.poi_id", "b.d2")
