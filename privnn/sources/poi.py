"""Point-of-interest sets, their held-out queries, users and moves, from the given tables.

Coordinates are integers from 1 to 2^31 - 1 (0 marks a dummy); extents are taken over a set and its queries.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.ranking import dense_rank_global

SIDE = 2**31 - 1
SETS = ("poi_uniform", "poi_gauss", "poi_skew", "poi_dup")
LINES = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_quantity", "l_shipdate"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def day(c: Column) -> Column:
    return F.unix_date(c.cast("date")).cast("long")


def second_of_day(c: Column) -> Column:
    return (F.hour(c) * 3600 + F.minute(c) * 60 + F.second(c)).cast("long")


def cut(rows: DataFrame, key: str, share: tuple[int, int]) -> DataFrame:
    """``rows`` with the key's place from 0 and ``_n``, the number of leading key values that are POIs."""
    ends = rows.agg(F.min(key).alias("_lo"), F.max(key).alias("_hi"))
    n = F.expr(f"(_hi - _lo + 1) * {share[0]} div {share[1]}")
    return rows.crossJoin(F.broadcast(ends)).withColumn("_n", n).withColumn("_at", F.col(key) - F.col("_lo"))


def raw_points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(id, x, y, is_query) before scaling."""
    if name == "poi_uniform":
        rows = cut(table(spark, sf_dir, "orders").select("o_orderkey", cents(F.col("o_totalprice")).alias("x"), day(F.col("o_orderdate")).alias("y")), "o_orderkey", (14, 15))
        total = F.col("_hi") - F.col("_lo") + 1
        last = F.col("_at") >= total - F.least(F.lit(1000), F.expr("(_hi - _lo + 1) div 15"))
        return rows.where((F.col("_at") < F.col("_n")) | last).select(F.col("o_orderkey").alias("id"), "x", "y", (F.col("_at") >= F.col("_n")).alias("is_query"))
    if name == "poi_gauss":
        rows = cut(table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").alias("e")), "vec_id", (1, 1))
        pairs = F.transform(F.sequence(F.lit(0), F.lit(31)), lambda j: F.struct(F.get("e", 2 * j).alias("a"), F.get("e", 2 * j + 1).alias("b")))
        each = rows.select("vec_id", "_at", (F.col("_hi") - F.col("_lo") + 1).alias("_total"), F.posexplode(pairs).alias("j", "p"))
        micro = lambda c: F.round(F.col(c).cast("double") * 1_000_000).cast("long")
        held = F.col("_at") >= F.col("_total") - 32
        rank = (F.col("_at") - (F.col("_total") - 32)) * 32 + F.col("j")
        return each.where(~held | (rank < 1000)).select((F.col("vec_id") * 32 + F.col("j")).alias("id"), micro("p.a").alias("x"), micro("p.b").alias("y"), held.alias("is_query"))
    if name == "poi_skew":
        rows = cut(table(spark, sf_dir, "events").select("event_id", cents(F.col("value")).alias("x"), second_of_day(F.col("ts")).alias("y")), "event_id", (9, 10))
        rest = F.col("_hi") - F.col("_lo") + 1 - F.col("_n")
        step = F.greatest(F.lit(1), F.expr("(_hi - _lo + 1 - _n) div 1000"))
        over = F.col("_at") - F.col("_n")
        chosen = (over >= 0) & (over % step == 0) & (over < step * F.least(rest, F.lit(1000)))
        return rows.where((F.col("_at") < F.col("_n")) | chosen).select(F.col("event_id").alias("id"), "x", "y", (F.col("_at") >= F.col("_n")).alias("is_query"))
    if name == "poi_dup":
        ranked = dense_rank_global(table(spark, sf_dir, "lineitem").select(*LINES), LINES)
        return ranked.select((F.col("rank") + 1).cast("long").alias("id"), F.col("l_quantity").cast("long").alias("x"), F.dayofmonth("l_shipdate").cast("long").alias("y"), F.lit(False).alias("is_query"))
    raise ValueError(f"unknown set {name}")


def normalise(points: DataFrame) -> DataFrame:
    """Scale x and y of all rows to 1..SIDE, exactly, in integers."""
    ends = points.agg(*[f(c).alias(f"_{c}{k}") for c in "xy" for k, f in (("0", F.min), ("1", F.max))])
    scaled = [F.expr(f"1 + ({c} - _{c}0) * {SIDE - 1} div greatest(_{c}1 - _{c}0, 1)").alias(f"q{c}") for c in "xy"]
    return points.crossJoin(F.broadcast(ends)).select(*[c for c in points.columns if c not in "xy"], *scaled)


def poi_set(spark: SparkSession, sf_dir: str, name: str, n: int | None = None) -> DataFrame:
    """(poi_id, qx, qy); ``n`` keeps the first n ids for the data-size sweeps."""
    out = normalise(raw_points(spark, sf_dir, name)).where("not is_query").select(F.col("id").alias("poi_id"), "qx", "qy")
    return out if n is None else out.orderBy("poi_id").limit(n)


def query_set(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(query_id, qx, qy): held-out locations distributed like the POIs."""
    return normalise(raw_points(spark, sf_dir, name)).where("is_query").select(F.col("id").alias("query_id"), "qx", "qy")


def users(spark: SparkSession, sf_dir: str, name: str, n: int) -> DataFrame:
    """(user_id, qx, qy): the first ``n`` subscribers, scaled over those taken; all there are if ``n`` is more."""
    if name == "users_uniform":
        rows = dense_rank_global(table(spark, sf_dir, "lineitem").select(*LINES).orderBy(*LINES).limit(n), LINES)
        rows = rows.select((F.col("rank") + 1).cast("long").alias("id"), cents(F.col("l_extendedprice")).alias("x"), day(F.col("l_shipdate")).alias("y"))
    else:
        rows = table(spark, sf_dir, "events")
        rows = rows.withColumn("_k", (F.col("event_id") * 48271) % 100003).orderBy("_k", "event_id").limit(n)
        rows = rows.select(F.col("event_id").alias("id"), cents(F.col("value")).alias("x"), second_of_day(F.col("ts")).alias("y"))
    return normalise(rows).select(F.col("id").alias("user_id"), "qx", "qy")


def moves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, ts, event_id, qx, qy): all events as moves."""
    rows = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", cents(F.col("value")).alias("x"), second_of_day(F.col("ts")).alias("y"))
    return normalise(rows).select("user_id", "ts", "event_id", "qx", "qy")


def payload_docs(spark: SparkSession, sf_dir: str, size: int = 128) -> DataFrame:
    """(doc_id, piece, obj): whole texts as general objects of one size, in pieces of ``size`` bytes.

    A piece is a 2-byte length and the bytes, zero-padded; an empty text is one empty piece.
    """
    raw = F.encode(F.coalesce("text", F.lit("")), "utf-8")
    last = F.expr(f"greatest(octet_length(coalesce(text, '')) - 1, 0) div {size}").cast("int")
    each = table(spark, sf_dir, "documents").select("doc_id", raw.alias("raw"), F.explode(F.sequence(F.lit(0), last)).alias("piece"))
    part = each.select("doc_id", "piece", F.substring("raw", F.col("piece") * size + 1, F.lit(size)).alias("part"))
    head = F.unhex(F.lpad(F.hex(F.length("part").cast("long")), 4, "0"))
    return part.select("doc_id", "piece", F.concat(head, F.unhex(F.rpad(F.hex("part"), 2 * size, "0"))).alias("obj"))


def bits_16(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(idx, bit): the 16-bit worked example, from the sixteen lowest order keys."""
    rows = table(spark, sf_dir, "orders").select("o_orderkey").orderBy("o_orderkey").limit(16)
    from pyspark.sql import Window

    idx = F.row_number().over(Window.orderBy("o_orderkey"))
    return rows.select(idx.alias("idx"), F.expr("cast((o_orderkey * 7 div 3) % 2 as int)").alias("bit"))
