"""Approximate nearest neighbours from bucket indexes, in clear (for analytics) or by oblivious fetch."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hilbert
from ..functions.geometry import cell_expr, dist2, mindist2
from ..functions.residues import make_keys
from ..sources.poi import SIDE
from . import fetch
from .buckets import BucketIndex, with_key
from .ranking import dense_rank_global, reliable

BROADCAST_ROOT = 2_000_000  # entries of a root that is broadcast as one array
FEW_BOXES = 1000


def choose_column(index: BucketIndex, queries: DataFrame) -> DataFrame:
    """``queries`` with ``col``, the bucket each user fetches; done by the user from the root."""
    if index.kind == "hilbert":
        keyed = queries.withColumn("hkey", hilbert.key(F.col("qx"), F.col("qy")))
        if index.t > BROADCAST_ROOT:
            return next_key(index.root, keyed)
        # next leaf key at or after each query's key: halving of the root, which is a few MB
        keys = index.root.agg(F.sort_array(F.collect_list(F.struct("hi_key", "bucket"))).alias("keys"))
        at = F.aggregate(F.sequence(F.lit(0), F.lit(max(1, index.t).bit_length())), F.struct(F.lit(0).alias("lo"), (F.size("keys") - 1).alias("hi")), lambda s, _: _halve(s))
        return keyed.crossJoin(F.broadcast(keys)).withColumn("col", F.element_at("keys", at["lo"] + 1)["bucket"]).drop("hkey", "keys")
    if index.kind == "kd":
        return containing_box(index.root, queries, index.t)
    return nearest_box(index.root, queries, index.t)


def _covered(root: DataFrame, g: int) -> DataFrame:
    """Boxes with each cell (cx, cy) of a grid that they touch; an upper edge that is beyond the space is cut."""
    inside = lambda c: F.least(F.greatest(F.col(c), F.lit(1)), F.lit(SIDE))
    edged = root.select("*", *[inside(c).alias(f"_{c}") for c in ("xlo", "ylo", "xhi", "yhi")])
    span = lambda a: F.explode(F.sequence(F.expr(cell_expr(f"_{a}lo", str(g))), F.expr(cell_expr(f"_{a}hi", str(g)))))
    return edged.withColumn("cx", span("x")).withColumn("cy", span("y")).drop("_xlo", "_ylo", "_xhi", "_yhi")


def containing_box(root: DataFrame, queries: DataFrame, t: int) -> DataFrame:
    """``queries`` with ``col``, the half-open rectangle that contains each: an equi-join on cells, then a filter."""
    g = max(1, math.isqrt(t))
    at = queries.withColumn("cx", F.expr(cell_expr("qx", str(g)))).withColumn("cy", F.expr(cell_expr("qy", str(g))))
    inside = "qx >= xlo and qx < xhi and qy >= ylo and qy < yhi"
    return at.join(_covered(root, g), ["cx", "cy"]).where(inside).select(*queries.columns, F.col("bucket").alias("col"))


def nearest_box(root: DataFrame, queries: DataFrame, t: int, few: int = FEW_BOXES) -> DataFrame:
    """``queries`` with ``col``, the box nearest to each; of equally near ones the smaller, then the lower bucket.

    Up to ``few`` boxes are compared whole. Beyond, boxes are looked for ring after ring of grid cells around a query,
    until the ring lies beyond the nearest box found; most queries need one round.
    """
    box = [F.col(c) for c in ("xlo", "ylo", "xhi", "yhi")]
    area = (box[2] - box[0]).cast("decimal(20,0)") * (box[3] - box[1]).cast("decimal(20,0)")
    best = F.min(F.struct(mindist2(F.col("qx"), F.col("qy"), *box).alias("d"), area.alias("a"), F.col("bucket").alias("bucket"))).alias("o")
    columns = queries.columns
    if t <= few:
        return queries.crossJoin(F.broadcast(root)).groupBy(*columns).agg(best).select(*columns, F.col("o.bucket").alias("col"))
    g = max(1, math.isqrt(t))
    width, cells, done, ring = SIDE // g, reliable(_covered(root, g)), None, 1
    left = queries.withColumn("_ax", F.expr(cell_expr("qx", str(g)))).withColumn("_ay", F.expr(cell_expr("qy", str(g))))
    while True:
        span = lambda c: F.explode(F.sequence(F.greatest(F.col(c) - ring, F.lit(0)), F.least(F.col(c) + ring, F.lit(g - 1))))  # noqa: E731,B023
        near = left.withColumn("cx", span("_ax")).withColumn("cy", span("_ay")).join(cells, ["cx", "cy"]).groupBy(*left.columns).agg(best)
        safe = F.lit(ring * (width - 1)).cast("long")
        got = reliable(near.where((F.col("o.d") < safe * safe) | F.lit(ring >= g)))
        part = got.select(*columns, F.col("o.bucket").alias("col"))
        done = part if done is None else done.unionByName(part)
        left = reliable(left.join(got.select("query_id"), "query_id", "left_anti"))
        if ring >= g or left.isEmpty():
            return done
        ring = min(2 * ring, g)


def next_key(root: DataFrame, keyed: DataFrame) -> DataFrame:
    """The same for a root too large for one array: keys and queries are sorted together by key, in ranges."""
    both = root.select(F.col("hi_key").alias("hkey"), F.lit(1).alias("_q"), F.col("bucket").cast("long").alias("id")).unionByName(keyed.select("hkey", F.lit(0).alias("_q"), F.col("query_id").alias("id")))
    ranked = dense_rank_global(both, ["hkey", "_q", "id"], "_at").withColumn("_block", F.expr("_at div 65536"))
    bucket = F.when(F.col("_q") == 1, F.col("id"))
    near = ranked.withColumn("_hi", F.first(bucket, True).over(Window.partitionBy("_block").orderBy("_at").rowsBetween(0, Window.unboundedFollowing)))
    firsts = ranked.where("_q = 1").groupBy("_block").agg(F.min_by("id", "_at").alias("_first"))
    blocks = ranked.select("_block").distinct().join(firsts, "_block", "left")
    after = blocks.select("_block", F.first("_first", True).over(Window.orderBy("_block").rowsBetween(1, Window.unboundedFollowing)).alias("_after"))
    last = root.agg(F.max_by("bucket", "hi_key").cast("long").alias("_last"))
    found = near.where("_q = 0").join(F.broadcast(after), "_block").crossJoin(F.broadcast(last)).select(F.col("id").alias("query_id"), F.coalesce("_hi", "_after", "_last").cast("int").alias("col"))
    return keyed.drop("hkey").join(found, "query_id")


def _halve(s):
    mid = F.floor((s["lo"] + s["hi"]) / 2).cast("int")
    right = (s["lo"] < s["hi"]) & (F.element_at("keys", mid + 1)["hi_key"] < F.col("hkey"))
    return F.struct(F.when(right, mid + 1).otherwise(s["lo"]).alias("lo"), F.when(right | (s["lo"] >= s["hi"]), s["hi"]).otherwise(mid).alias("hi"))


def knn(index: BucketIndex, queries: DataFrame, i: int = 1, mode: str = "private", k_bits: int = 256, seed: int = 1) -> DataFrame:
    """The first ``i`` of each user's fetched bucket.

    Private answers are (query_id, i, qx, qy, d2): what the fetched records say, without a second look at the server's
    table. ``mode='clear'`` joins instead of fetching and gives (query_id, i, poi_id, d2).
    """
    chosen = choose_column(index, queries)
    if mode == "clear":
        got, named = fetch.fetch_clear(index.matrix, chosen.select("query_id", "col")), ["poi_id"]
    else:
        got, named = fetch.fetch_columns(index.objects(), chosen.select("query_id", "col"), rows=index.t, cols=index.t, k=k_bits, seed=seed), ["qx", "qy"]
    pairs = got.join(queries.select("query_id", F.col("qx").alias("ux"), F.col("qy").alias("uy")), "query_id")
    pairs = pairs.select("query_id", *named, dist2(F.col("qx"), F.col("qy"), F.col("ux"), F.col("uy")).alias("d2"))
    w = Window.partitionBy("query_id").orderBy("d2", *named)
    return pairs.withColumn("i", F.row_number().over(w)).where(F.col("i") <= i).select("query_id", "i", *named, "d2")


def nn(index: BucketIndex, queries: DataFrame, mode: str = "private", **options) -> DataFrame:
    """(query_id, poi_id, d2) in clear, (query_id, qx, qy, d2) by private fetch."""
    return knn(index, queries, 1, mode, **options).drop("i")


def binary_search_private(index: BucketIndex, qx: int, qy: int, k_bits: int = 256, seed: int = 1, order: int = hilbert.ORDER) -> tuple[dict, int]:
    """The POI next to one user's key along the curve, by private binary search over the ordered list: one fetch a probe.

    The list lies in the matrix of a Hilbert index, so a probe of a rank fetches the rank's column. Returns the record
    (hkey, qx, qy, gap) and the number of fetches; each of them reveals a whole column.
    """
    spark = index.matrix.sparkSession
    keyed = lambda df: df.withColumn("hkey", hilbert.key(F.col("qx"), F.col("qy"), order))
    mine = keyed(spark.createDataFrame([(qx, qy)], "qx long, qy long")).first()["hkey"]
    keys, objects, fetches, best = make_keys(k_bits, seed), index.objects(), 0, None
    lo, hi = 0, index.n - 1
    while lo <= hi:
        mid = (lo + hi) // 2
        target = spark.createDataFrame([(fetches, mid // index.t)], "query_id long, col int")
        column = keyed(fetch.fetch_columns(objects, target, rows=index.t, cols=index.t, keys=keys, seed=seed + fetches)).collect()
        fetches += 1
        for r in column:  # the whole column is known now
            found = (abs(r["hkey"] - mine), r["hkey"], r["qx"], r["qy"])
            best = found if best is None or found < best else best
        at = next(r["hkey"] for r in column if r["row"] == mid % index.t)
        lo, hi = (mid + 1, hi) if at < mine else (lo, mid - 1)
    return {"gap": best[0], "hkey": best[1], "qx": best[2], "qy": best[3]}, fetches


def hilbert_nearest_key(pois: DataFrame, queries: DataFrame, order: int = hilbert.ORDER) -> DataFrame:
    """(query_id, poi_id, gap): the POI of the key nearest to the user's along the curve, of two the lower key's.

    A join as of the key in both directions: POIs and queries are ranked together in one range-partitioned sort; within
    partitions the last POI before and the first after are carried, and partition borders are filled from one row each.
    """
    both = with_key(pois, order).select("hkey", F.lit(0).alias("_q"), F.col("poi_id").alias("id")).unionByName(with_key(queries, order).select("hkey", F.lit(1).alias("_q"), F.col("query_id").alias("id")))
    ranked = dense_rank_global(both, ["hkey", "_q", "id"], "_at").withColumn("_block", F.expr("_at div 65536"))
    poi = F.when(F.col("_q") == 0, F.struct("hkey", "id"))
    inner = Window.partitionBy("_block").orderBy("_at")
    near = ranked.withColumn("_lo", F.last(poi, True).over(inner.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_hi", F.first(poi, True).over(inner.rowsBetween(0, Window.unboundedFollowing)))
    ends = ranked.where("_q = 0").groupBy("_block").agg(F.min(F.struct("hkey", "id")).alias("_first"), F.max(F.struct("hkey", "id")).alias("_last"))
    edge = Window.orderBy("_block")
    blocks = ranked.select("_block").distinct().join(ends, "_block", "left")
    borders = blocks.select("_block", F.last("_last", True).over(edge.rowsBetween(Window.unboundedPreceding, -1)).alias("_before"), F.first("_first", True).over(edge.rowsBetween(1, Window.unboundedFollowing)).alias("_after"))
    near = near.where("_q = 1").join(F.broadcast(borders), "_block")
    lo, hi = F.coalesce("_lo", "_before"), F.coalesce("_hi", "_after")
    gaps = F.array(F.struct((F.col("hkey") - lo["hkey"]).alias("gap"), lo["hkey"].alias("hkey"), lo["id"].alias("poi_id")), F.struct((hi["hkey"] - F.col("hkey")).alias("gap"), hi["hkey"].alias("hkey"), hi["id"].alias("poi_id")))
    best = F.array_min(F.filter(gaps, lambda g: g["gap"].isNotNull()))
    return near.select(F.col("id").alias("query_id"), best["poi_id"].alias("poi_id"), best["gap"].alias("gap"))


def binary_search_cost(n: int, rows: int | None = None) -> dict[str, int]:
    """Fetches and POIs revealed by searching the ordered list privately, one fetch a probe."""
    probes = max(1, math.ceil(math.log2(n + 1))) if n else 0
    side = rows or (math.isqrt(max(0, n - 1)) + 1)
    return {"fetches": probes, "revealed": min(n, probes * side)}
