"""The experiment workloads: one DataFrame each of (method, poi_set, k, n, metric, value)."""

from __future__ import annotations

import math
import statistics
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import residues
from .functions.geometry import cell_expr
from .operators import approx, baseline, buckets, client, cloaking, compress, exact, granularity, matrix, measures, mining, parallel, server, shape
from .operators.ranking import reliable
from .plans import build as plans
from .sources import poi

KS = (256, 512, 768, 1024, 1280)
SCHEMA = "method string, poi_set string, k int, n long, metric string, value double"


def _frame(spark, rows) -> DataFrame:
    return spark.createDataFrame([(m, s, int(k), int(n), x, float(v)) for m, s, k, n, x, v in rows], SCHEMA)


def _build(method: str, pois: DataFrame) -> buckets.BucketIndex:
    return {"hb": buckets.build_hilbert, "kb": buckets.build_kd, "rb": buckets.build_rtree}[method](pois)


def _ones(objects: DataFrame) -> int:
    return int(objects.agg(F.sum(matrix.ones("obj"))).first()[0] or 0)


def server_seconds(objects: DataFrame, cols: int, k: int, variant: str = "ones", repeats: int = 3) -> float:
    """Median wall time of one request over a matrix that is dealt already; compression of the replies included."""
    keys = residues.make_keys(k, k)
    y = residues.request(keys, cols, 0, 1)
    return _median(lambda: compress.deflate(server.product(objects, {0: y}, keys.n, variant=variant, ready=True)).collect(), repeats)


def _median(f, repeats: int) -> float:
    """Median seconds of ``f``, run once before to warm up."""
    f()
    took = []
    for _ in range(repeats):
        started = time.perf_counter()
        f()
        took.append(time.perf_counter() - started)
    return statistics.median(took)


def sweep(total: int) -> list[int]:
    """Five data sizes up to all there is."""
    return sorted({max(1, total * f // 100) for f in (10, 25, 50, 75, 100)})


def chosen_grid(pois: DataFrame, count: int = 5, seed: int = 3, unit: str = "mbit") -> tuple[int, DataFrame]:
    """The grid of the slope rule, from a random sample of grids between 2 and about half a POI a cell, and that sample."""
    n = pois.count()
    hi = max(6, min(128, math.isqrt(2 * n)))
    samples = reliable(granularity.sample(pois, granularity.random_grids(2, hi, count, seed)))
    best = granularity.optimum(granularity.fit(samples, "rational", unit))
    return (granularity.optimum(granularity.fit(samples, "loglog", unit)) if best is None else best), samples


def _matrix_of(method: str, pois: DataFrame):
    """(records by rows, columns, rows, bits an object, POIs in the fullest cell) of an index."""
    if method == "gx":
        ix = exact.build_grid(pois, chosen_grid(pois)[0])
        return ix.slots(), ix.cols, ix.rows, ix.m, ix.pmax
    ix = _build(method, pois)
    return ix.objects(), ix.t, ix.t, 64, 1


def vary_k(spark: SparkSession, sf_dir: str, methods=("hb", "rb"), name: str = "poi_skew", timed: bool = True, n: int | None = None, ks=KS) -> DataFrame:
    """Communication, products and seconds of one request against modulus bits; the grid is the chosen one."""
    pois = reliable(poi.poi_set(spark, sf_dir, name, n))
    n, rows = pois.count(), []
    for method in methods:
        objects, s, r, m, _ = _matrix_of(method, pois)
        products = _ones(objects)
        ready = reliable(server.arranged(objects)) if timed else None
        for k in ks:
            rows += [(method, name, k, n, "comm_bits", shape.cost(s, r, m, k)), (method, name, k, n, "products", products)]
            if timed:
                rows.append((method, name, k, n, "server_s", server_seconds(ready, s, k, repeats=1)))
    return _frame(spark, rows)


def vary_n(spark: SparkSession, sf_dir: str, methods=("hb", "rb"), names=("poi_uniform", "poi_gauss"), sizes=None, k: int = 768, timed: bool = True) -> DataFrame:
    """Communication, products and seconds of one request against the number of POIs, up to all there are."""
    rows = []
    for name in names:
        whole = reliable(poi.poi_set(spark, sf_dir, name))
        for size in sizes or sweep(whole.count()):
            pois = reliable(whole.orderBy("poi_id").limit(size))
            for method in methods:
                objects, s, r, m, pmax = _matrix_of(method, pois)
                rows += [(method, name, k, size, "comm_bits", shape.cost(s, r, m, k)), (method, name, k, size, "products", _ones(objects)), (method, name, k, size, "pmax", pmax)]
                if timed:
                    rows.append((method, name, k, size, "server_s", server_seconds(reliable(server.arranged(objects)), s, k, repeats=1)))
    return _frame(spark, rows)


def error(spark: SparkSession, sf_dir: str, names=("poi_uniform", "poi_gauss", "poi_skew"), methods=("hb", "kb", "rb")) -> DataFrame:
    """Accuracy of the bucket methods on held-out queries."""
    rows = []
    for name in names:
        pois, asks = reliable(poi.poi_set(spark, sf_dir, name)), reliable(poi.query_set(spark, sf_dir, name))
        truth, n = reliable(baseline.nn_brute(pois, asks)), pois.count()
        for method in methods:
            r = measures.error_summary(approx.nn(_build(method, pois), asks, "clear"), truth).first()
            rows += [(method, name, 0, n, c, r[c]) for c in ("exact_rate", "mean_error", "worst_error")]
    return _frame(spark, rows)


def grid_table(spark: SparkSession, sf_dir: str, names=("poi_uniform", "poi_gauss", "poi_skew"), sizes=None) -> DataFrame:
    """Chosen grids by set and size, from random samples of grids by owners; the residual of each fit beside them."""
    rows = []
    for name in names:
        whole = reliable(poi.poi_set(spark, sf_dir, name))
        for n in sizes or sweep(whole.count()):
            samples = chosen_grid(reliable(whole.orderBy("poi_id").limit(n)))[1]
            for family in ("rational", "loglog"):
                model = granularity.fit(samples, family)
                best = granularity.optimum(model)
                rows += [(family, name, 768, n, "g_opt", -1 if best is None else best), (family, name, 768, n, "worst_rel", model["worst_rel"])]
    return _frame(spark, rows)


def granularity_curve(spark: SparkSession, sf_dir: str, names=("poi_uniform", "poi_gauss", "poi_skew")) -> DataFrame:
    """Fullest cell, communication and work of the sampled grids of each set."""
    rows = []
    for name in names:
        for r in chosen_grid(reliable(poi.poi_set(spark, sf_dir, name)), 6)[1].collect():
            rows += [(f"g={r['g']}", name, 768, r["n"], c, r[c]) for c in ("pmax", "comm_bits", "work")]
    return _frame(spark, rows)


def plan_gain(spark: SparkSession, sf_dir: str, name: str = "poi_skew", support: float = 0.05, blocks=(8, 12), ks=(256, 768, 1280), n: int | None = None) -> DataFrame:
    """Products and seconds without and with mined plans, for buckets and for the grid.

    The shortest itemset worth a look-up comes from measured times of a product and a look-up (``mining.cutoffs``).
    """
    pois, rows = reliable(poi.poi_set(spark, sf_dir, name, n)), []
    for method in ("hb", "gx"):
        objects, s, *_ = _matrix_of(method, pois)
        ready = reliable(server.arranged(objects))
        total = ready.select("row").distinct().count() * 64
        tx, plain = reliable(mining.transactions(ready)), {k: server_seconds(ready, s, k, repeats=1) for k in ks}
        for w in blocks:
            sets = reliable(mining.apriori(tx, support, total, min_len=mining.cutoffs(768)["min_len"], block_cols=w))
            r = plans.multiplications(plans.build(tx, sets, w)).first()
            rows += [(f"{method}/{w}", name, 0, pois.count(), c, r[c]) for c in ("naive", "planned", "saved")]
            known = plans.as_dictionary(sets)
            for k in ks:
                keys = residues.make_keys(k, k)
                y = residues.request(keys, s, 0, 1)
                took = _median(lambda: compress.deflate(plans.product_planned(ready, {0: y}, keys.n, known, w, ready=True)).collect(), 1)  # noqa: B023
                rows += [(f"{method}/{w}", name, k, pois.count(), "plain_s", plain[k]), (f"{method}/{w}", name, k, pois.count(), "planned_s", took)]
    return _frame(spark, rows)


def speedup(spark: SparkSession, sf_dir: str, name: str = "poi_skew", parts=(1, 2, 4, 8), k: int = 768, n: int | None = None) -> DataFrame:
    """Seconds of one request by the number of row partitions, cut by rows and by 1 bits, and the speed-up each cut allows.

    Times follow the cores that the session has; ``allowed`` is total work over the largest part's.
    """
    pois, rows = reliable(poi.poi_set(spark, sf_dir, name, n)), []
    n = pois.count()
    for method in ("hb", "gx"):
        objects, s, *_ = _matrix_of(method, pois)
        objects = reliable(objects)
        for weight in ("rows", "ones"):
            for p in parts:
                ready = reliable(server.arranged(objects, p, weight))
                rows.append((f"{method}/{weight}", name, k, n, f"allowed_{p}", parallel.balance(parallel.partition_rows(objects, p, weight)).first()["speedup"]))
                rows.append((f"{method}/{weight}", name, k, n, f"seconds_{p}", server_seconds(ready, s, k, repeats=1)))
    return _frame(spark, rows)


def _client(spark, pois: DataFrame, name: str, k: int, methods=("hb", "gx")) -> list:
    """Seconds of the user: a request, and decoding of what it needs of the replies, really decoded."""
    rows, n, keys = [], pois.count(), residues.make_keys(k, k)
    for method in methods:
        objects, s, _, _, pmax = _matrix_of(method, pois)
        took = _median(lambda: residues.request(keys, s, 0, 1), 3)  # noqa: B023
        replies = server.product(objects, {0: residues.request(keys, s, 0, 1)}, keys.n)
        mine = reliable(replies if method == "hb" else replies.where(F.col("row") < pmax))  # all rows of a bucket, one of a grid
        decode = _median(lambda: client.decode_bits(mine, keys).agg(F.sum("value")).collect(), 1)  # noqa: B023
        rows += [(method, name, k, n, "request_s", took), (method, name, k, n, "decode_s", decode), (method, name, k, n, "replies", mine.count())]
    return rows


def client_cost(spark: SparkSession, sf_dir: str, name: str = "poi_skew", ks=KS) -> DataFrame:
    """User seconds against modulus bits."""
    pois = reliable(poi.poi_set(spark, sf_dir, name))
    return _frame(spark, [r for k in ks for r in _client(spark, pois, name, k)])


def client_cost_n(spark: SparkSession, sf_dir: str, name: str = "poi_gauss", k: int = 768) -> DataFrame:
    """User seconds against data size."""
    whole = reliable(poi.poi_set(spark, sf_dir, name))
    return _frame(spark, [r for n in sweep(whole.count()) for r in _client(spark, reliable(whole.orderBy("poi_id").limit(n)), name, k)])


def _gx_disclosed(pois: DataFrame, asks: DataFrame, g: int) -> float:
    ix = exact.build_grid(pois, g)
    at = ix.place(asks.withColumn("cell_row", F.expr(cell_expr("qy", str(g)))).withColumn("cell_col", F.expr(cell_expr("qx", str(g))))).select("query_id", "col")
    return measures.disclosed(ix.place(ix.contents), at).agg(F.avg("distinct")).first()[0]


def disclosure(spark: SparkSession, sf_dir: str, pairs=(("poi_uniform", "users_uniform"), ("poi_skew", "users_skew")), counts=tuple(1000 << i for i in range(8)), ks=(20,)) -> DataFrame:
    """POIs learned a query and as a share of all: buckets, the chosen grid, and the cloaking baseline by subscribers and K.

    Counts of subscribers go up to all that the tables have; each larger count stands for all of them, once.
    """
    rows = []
    for name, users in pairs:
        pois, asks = reliable(poi.poi_set(spark, sf_dir, name)), poi.query_set(spark, sf_dir, name)
        n, hb = pois.count(), buckets.build_hilbert(pois)
        seen = {"hb": measures.disclosed(hb.matrix, approx.choose_column(hb, asks).select("query_id", "col")).agg(F.avg("distinct")).first()[0], "gx": _gx_disclosed(pois, asks, chosen_grid(pois)[0])}
        rows += [(method, name, 0, n, metric, v) for method, d in seen.items() for metric, v in (("disclosed", d), ("share", d / n))]
        there = poi.table(spark, sf_dir, "lineitem" if users == "users_uniform" else "events").count()
        for c in sorted({min(c, there) for c in counts}):
            who = reliable(poi.users(spark, sf_dir, users, c))
            for k in ks:
                region = reliable(cloaking.regions(who, k))
                per = cloaking.candidates(region, pois).groupBy("run").agg(F.count(F.lit(1)).alias("c"))
                d = region.join(per, "run").agg(F.sum(F.size("members") * F.col("c")) / F.sum(F.size("members"))).first()[0]
                rows += [(f"cloak/{c}", name, k, n, "disclosed", d), (f"cloak/{c}", name, k, n, "share", d / n)]
    return _frame(spark, rows)


def shape_ablation(spark: SparkSession, sf_dir: str, names=("poi_uniform", "poi_gauss", "poi_skew"), k: int = 768) -> DataFrame:
    """Square against rectangular grids, raw against deflated bucket replies and the share that compression leaves."""
    rows, toy = [], residues.make_keys(256, 6)
    for name in names:
        pois = reliable(poi.poi_set(spark, sf_dir, name))
        n, g = pois.count(), chosen_grid(pois)[0]
        ix = exact.build_grid(pois, g)
        rows += [("gx/square", name, k, n, "comm_bits", shape.cost(g, g, ix.m, k)), ("gx/rect", name, k, n, "comm_bits", shape.cost(ix.cols, ix.rows, ix.m, k))]
        hb = buckets.build_hilbert(pois)
        r = compress.deflate(server.product(hb.objects(), {0: residues.request(toy, hb.t, 0, 1)}, toy.n)).first()
        rows += [("hb/raw", name, 256, n, "reply_bytes", r["raw_bytes"]), ("hb/deflated", name, 256, n, "reply_bytes", r["sent_bytes"]), ("hb/deflated", name, 256, n, "share_left", r["sent_bytes"] / r["raw_bytes"])]
    return _frame(spark, rows)


def recursion(spark: SparkSession, sf_dir: str, sizes=None, k: int = 768) -> DataFrame:
    """Bits and products of the flat and of the recursive fetch, by formula; sets are the orders of each year."""
    if sizes is None:
        sizes = sorted(r["count"] for r in poi.table(spark, sf_dir, "orders").groupBy(F.year("o_orderdate")).count().collect())
    rows = []
    for n in sizes:
        t = buckets.side_of(n)
        r2 = max(1, round((t / k) ** 0.5))
        s2 = -(-t // r2)
        rows += [("flat", "-", k, n, "bits", 2 * k * t), ("recursive", "-", k, n, "bits", k * (t + s2) + k * k * r2), ("flat", "-", k, n, "products", n), ("recursive", "-", k, n, "products", n + t * k)]
    return _frame(spark, rows)


def correlation(spark: SparkSession, sf_dir: str, hours: int = 6, k: int = 20) -> DataFrame:
    """Chance to name a mover after each hour, cloaked; constant for the oblivious fetch."""
    from .operators import attack

    got = attack.intersect(attack.runs_at_ticks(attack.places_at_ticks(poi.moves(spark, sf_dir), hours), k))
    per = got.groupBy("tick").agg(F.avg("probability").alias("value"), F.count(F.lit(1)).alias("n"))
    return per.select(F.lit("cloak").alias("method"), F.lit("moves").alias("poi_set"), F.lit(k).alias("k"), F.col("n").cast("long").alias("n"), F.concat(F.lit("probability_"), "tick").alias("metric"), "value")
