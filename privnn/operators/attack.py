"""What an attacker learns from regions: intersection over time, chance inside one region, a directory."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .buckets import with_key
from .ranking import dense_rank_global


def places_at_ticks(moves: DataFrame, hours: int) -> DataFrame:
    """(tick, user_id, qx, qy): each user's last known place at the end of each of the first ``hours`` whole hours."""
    first = F.broadcast(moves.agg(F.min(F.date_trunc("hour", "ts")).alias("_t0")))
    m = moves.crossJoin(first).withColumn("h", F.expr("cast(timestampdiff(HOUR, _t0, ts) as int)"))
    last = m.groupBy("user_id", "h").agg(F.max(F.struct("ts", "event_id", "qx", "qy")).alias("p"))
    ticks = last.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(hours - 1))).alias("tick"))
    both = ticks.select("user_id", F.col("tick").alias("h"), F.lit(None).cast(last.schema["p"].dataType).alias("p"), F.col("tick")).unionByName(last.select("user_id", "h", "p", F.lit(None).cast("int").alias("tick")))
    w = Window.partitionBy("user_id").orderBy("h", F.col("tick").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    known = both.withColumn("now", F.last("p", True).over(w)).where("tick is not null and now is not null")
    return known.select("tick", "user_id", "now.qx", "now.qy")


def runs_at_ticks(places: DataFrame, k: int) -> DataFrame:
    """(tick, user_id, run): the cloaking run of each user at each tick."""
    ranked = dense_rank_global(with_key(places), ["tick", "hkey", "user_id"])
    per = F.broadcast(ranked.groupBy("tick").agg(F.min("rank").alias("_first"), F.count(F.lit(1)).alias("_n")))
    return ranked.join(per, "tick").select("tick", "user_id", F.least(F.expr(f"(rank - _first) div {k}"), F.greatest(F.expr(f"_n div {k}") - 1, F.lit(0))).cast("int").alias("run"))


def intersect(runs: DataFrame) -> DataFrame:
    """(user_id, tick, suspects, probability): users in all regions of a mover from its first to each tick.

    Two users share all regions from a tick on exactly if their sequences of runs from there are equal, so suspects are
    counted by first tick and sequence; no pair of users is formed. Ticks are few, so a user has few sequences.
    """
    one = runs.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("tick", "run"))).alias("path"))
    spans = one.select("user_id", F.col("path")[0]["tick"].alias("first"), F.posexplode("path").alias("i", "from"), "path")
    spans = spans.select("user_id", "first", F.col("from.tick").alias("start"), F.explode(F.transform(F.slice("path", F.col("i") + 1, F.size("path")), lambda x, k: F.struct(x["tick"].alias("tick"), (k + 1).alias("n")))).alias("to"), F.slice("path", F.col("i") + 1, F.size("path")).alias("rest"))
    spans = spans.select("user_id", "first", "start", F.col("to.tick").alias("tick"), F.array_join(F.transform(F.slice("rest", 1, F.col("to.n")), lambda x: x["run"].cast("string")), "/").alias("history"))
    size = spans.groupBy("start", "tick", "history").agg(F.count(F.lit(1)).alias("suspects"))
    own = spans.where("start = first").join(size, ["start", "tick", "history"])
    return own.select("user_id", "tick", F.col("suspects").cast("int").alias("suspects"), (1 / F.col("suspects")).alias("probability"))


def identification(spark, ks: list[int], universe: int) -> DataFrame:
    """(method, k, probability): 1/K inside one region; 1 over all possible users for the oblivious fetch."""
    rows = [("cloak", k, 1.0 / k) for k in ks] + [("fetch", k, 1.0 / universe) for k in ks]
    return spark.createDataFrame(rows, "method string, k int, probability double")


def directory_join(asks: DataFrame, directory: DataFrame) -> DataFrame:
    """(ask_id, user_id): a pseudonym does not help if the place is in a directory."""
    return asks.join(directory, ["qx", "qy"]).select("ask_id", "user_id")
