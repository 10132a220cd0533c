"""Moving users as a stream: answers move by move, windows, late rows, the suspect set of a running attack."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import approx
from ..sources import poi


def folder(spark: SparkSession, name: str) -> str:
    """A folder that driver and executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a file stream with the table's own schema."""
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    source = spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 8)
    if any(f.endswith("/events.parquet") for f in table.inputFiles()):  # one file: a stream reads the folder around it
        return source.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return source.parquet(f"{sf_dir}/events.parquet")


def move_stream(spark: SparkSession, sf_dir: str, stream: DataFrame | None = None) -> DataFrame:
    """(event_id, user_id, ts, qx, qy), scaled by the extents that the batch table has."""
    ends = spark.read.parquet(f"{sf_dir}/events.parquet").agg(
        *[f(c(F.col(n))).alias(a + e) for a, n, c in (("x", "value", poi.cents), ("y", "ts", poi.second_of_day)) for e, f in (("0", F.min), ("1", F.max))]
    ).first()
    raw = (stream if stream is not None else event_stream(spark, sf_dir)).select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), poi.cents(F.col("value")).alias("x"), poi.second_of_day(F.col("ts")).alias("y"))
    scale = lambda c: F.expr(f"1 + ({c} - {ends[c + '0']}) * {poi.SIDE - 1} div {max(1, ends[c + '1'] - ends[c + '0'])}").alias(f"q{c}")
    return raw.select("event_id", "user_id", "ts", scale("x"), scale("y"))


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return what it wrote; complete results replace earlier ones."""
    spark, path = stream.sparkSession, folder(stream.sparkSession, "stream")
    if mode == "append":
        writer = stream.writeStream.outputMode("append").format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/log")
    else:
        def replace(df: DataFrame, _: int) -> None:
            df.write.mode("overwrite").parquet(f"{path}/out")

        writer = stream.writeStream.outputMode("complete").foreachBatch(replace).option("checkpointLocation", f"{path}/log")
    q = writer.trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def answers(moves: DataFrame, index) -> DataFrame:
    """(event_id, user_id, col): the bucket each move fetches, by halving the root, stateless."""
    return approx.choose_column(index, moves.withColumnRenamed("event_id", "query_id")).select(F.col("query_id").alias("event_id"), "user_id", "col")


def tumbling(moves: DataFrame, width: str = "1 hour") -> DataFrame:
    return moves.groupBy(F.window("ts", width).alias("w")).agg(F.count(F.lit(1)).alias("moves")).select(F.col("w.start").alias("start"), "moves")


def sliding(moves: DataFrame, width: str = "2 hours", slide: str = "1 hour") -> DataFrame:
    return moves.groupBy(F.window("ts", width, slide).alias("w")).agg(F.count(F.lit(1)).alias("moves")).select(F.col("w.start").alias("start"), "moves")


def sessions(moves: DataFrame, gap: str = "6 hours") -> DataFrame:
    return moves.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("moves")).select("user_id", F.col("w.start").alias("start"), "moves")


def deduplicated(moves: DataFrame) -> DataFrame:
    return moves.withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"])


def colocated(moves: DataFrame, minutes: int = 10, reach: int = 20_000_000) -> DataFrame:
    """(a, b): pairs of moves of different users within the time and the box, each once; watermarks on both sides."""
    left = moves.withWatermark("ts", "30 minutes").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("qx").alias("xa"), F.col("qy").alias("ya"), F.expr(f"qx div {reach}").alias("ca"))
    right = moves.withWatermark("ts", "30 minutes").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("qx").alias("xb"), F.col("qy").alias("yb"), F.explode(F.expr(f"array(qx div {reach} - 1, qx div {reach}, qx div {reach} + 1)")).alias("cb"))
    near = F.expr(f"ca = cb and tb between ta - interval {minutes} minutes and ta + interval {minutes} minutes and a < b and ua <> ub and abs(xa - xb) <= {reach} and abs(ya - yb) <= {reach}")
    return left.join(right, near).select("a", "b")


def running_suspects(runs: DataFrame, idle_hours: int = 24):
    """Per mover the suspects that survive every region so far; state is one shrinking list.

    ``runs`` is a stream of (user_id, tick, members), ticks counted in hours. A mover who has not moved for
    ``idle_hours`` of event time is forgotten, and starts anew with the next region. Returns (user_id, tick, suspects).
    """
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    hour = 3_600_000

    class Suspects(StatefulProcessor):
        def init(self, handle):
            self.handle = handle
            self.left = handle.getValueState("left", "ids array<bigint>, tick int")

        def handleInputRows(self, key, rows, timers):
            for part in rows:
                out = []
                for tick, members in sorted(zip(part["tick"], part["members"], strict=True), key=lambda r: r[0]):
                    tick, known = int(tick), {int(x) for x in members}
                    if self.left.exists():
                        ids, last = self.left.get()
                        if tick - last <= idle_hours:
                            known &= {int(x) for x in ids}
                    self.left.update((sorted(known), tick))
                    out.append((key[0], tick, len(known)))
                for t in list(self.handle.listTimers()):
                    self.handle.deleteTimer(t)
                self.handle.registerTimer((self.left.get()[1] + 1 + idle_hours) * hour)
                yield pd.DataFrame(out, columns=["user_id", "tick", "suspects"])

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):  # named as Spark names them
            self.left.clear()
            return iter(())

        def close(self):
            pass

    # the end of the hour, since the watermark begins at zero
    timed = runs.withColumn("at", F.timestamp_millis((F.col("tick").cast("long") + 1) * hour)).withWatermark("at", "1 hour")
    return timed.groupBy("user_id").transformWithStateInPandas(Suspects(), "user_id long, tick int, suspects int", "append", "EventTime")
