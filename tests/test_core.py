"""Number theory, curve, splits, worked examples and invariants of the nearest-neighbour methods."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from privnn.functions import hilbert, residues
from privnn.operators import approx, attack, baseline, buckets, client, cloaking, exact, fetch, granularity, matrix, mining, parallel, server, shape, voronoi
from privnn.plans import build as plans
from privnn.sources import poi


@pytest.fixture(scope="module")
def pois(spark, sf):
    return poi.poi_set(spark, sf, "poi_skew").cache()


@pytest.fixture(scope="module")
def asks(spark, sf):
    return poi.query_set(spark, sf, "poi_skew").cache()


@pytest.fixture(scope="module")
def truth(pois, asks):
    return {r["query_id"]: r["d2"] for r in baseline.nn_brute(pois, asks).collect()}


def test_squares_by_enumeration():
    for p, q in ((7, 11), (13, 17), (19, 23), (31, 37)):
        keys, n = residues.Keys(p, q), p * q
        squares = {x * x % n for x in range(1, n) if math.gcd(x, n) == 1}
        for z in range(1, n):
            if math.gcd(z, n) == 1:
                assert residues.is_square(z, keys) == (z in squares)
                assert residues.jacobi(z, n) == residues.jacobi(z, p) * residues.jacobi(z, q)


def test_keys_and_request_hide_the_column():
    keys = residues.make_keys(256, 3)
    assert keys.bits == 256 and residues.is_prime(keys.q1) and residues.is_prime(keys.q2)
    for wanted in (0, 4, 9):
        y = residues.request(keys, 10, wanted, 7)
        assert all(residues.jacobi(v, keys.n) == 1 for v in y)
        assert [residues.is_square(v, keys) for v in y].count(False) == 1 and not residues.is_square(y[wanted], keys)


def test_server_sees_no_secret():
    import inspect

    for name, f in inspect.getmembers(server, inspect.isfunction):
        if f.__module__ == server.__name__:
            assert not {"keys", "wanted", "target"} & set(inspect.signature(f).parameters), name


@pytest.mark.parametrize("order", [3, 4])
def test_hilbert_is_a_walk(spark, order):
    side = 1 << order
    g = spark.range(side * side).select((F.col("id") % side).alias("x"), F.expr(f"id div {side}").alias("y"))
    rows = g.withColumn("k", hilbert.key(F.col("x"), F.col("y"), order, order)).orderBy("k").collect()
    assert [r["k"] for r in rows] == list(range(side * side))
    assert all(abs(a["x"] - b["x"]) + abs(a["y"] - b["y"]) == 1 for a, b in zip(rows, rows[1:]))


def test_matrix_index_example(spark):
    rows = {r["idx"]: (r["row"], r["col"]) for r in matrix.layout(spark.range(1, 17).withColumnRenamed("id", "idx"), 16).collect()}
    assert rows[10] == (2, 3)
    assert [i for i, rc in rows.items() if rc[1] == 3] == [9, 10, 11, 12]


def test_split_example():
    assert not buckets.feasible(9, 4, 3, 3)
    cuts = {node: (lo, hi, cut) for node, _, lo, hi, cut, _ in buckets.plan_cuts(9, 3, 3)}
    assert cuts[1] == (0, 9, 3) and cuts[3] == (3, 9, 6)
    for n in (2, 10, 50, 121, 900):
        t = buckets.side_of(n)
        leaves = [hi - lo for _, _, lo, hi, cut, _ in buckets.plan_cuts(n, t, t) if cut < 0]
        assert sum(leaves) == n and max(leaves) <= t and len(leaves) <= t


def test_plan_example(spark):
    rows = [(i, 0, [c for c, b in enumerate(t) if b == "1"]) for i, t in enumerate(["001111", "101011", "011000", "001011"])]
    tx = spark.createDataFrame(rows, "row int, bit int, cols array<int>")
    bits = lambda t: sum(1 << c for c, b in enumerate(t) if b == "1")
    sets = spark.createDataFrame([(0, bits("001011"), [2, 4, 5], 3, 3), (0, bits("011000"), [1, 2], 2, 1)], "block int, mask long, cols array<int>, len int, support long")
    got = {r["row"]: (r["parts"], r["rest"]) for r in plans.build(tx, sets, 8).collect()}
    assert got[0] == ([bits("001011")], bits("000100"))
    assert got[1] == ([bits("001011")], bits("100000"))
    assert got[2] == ([bits("011000")], 0)
    assert got[3] == ([bits("001011")], 0)


def test_shape_rule():
    assert shape.best(16, 1) == (4, 4)
    for n in (100, 2500, 62000):
        for m in (1, 64, 640):
            least = min(range(1, n + 1), key=lambda r: shape.cost(-(-n // r), r, m, 1))
            r = shape.best(n, m)[0]
            cheap = lambda r, n=n, m=m: shape.cost(-(-n // r), r, m, 1)
            assert min(cheap(r), cheap(max(1, r - 1))) == cheap(least)


def test_all_products_decode_alike(spark):
    rng = random.Random(5)
    objects = spark.createDataFrame([(i % 5, i // 5, rng.getrandbits(16).to_bytes(2, "big")) for i in range(25)], "row int, col int, obj binary")
    stored = {(r["row"], r["col"]): bytes(r["obj"]) for r in objects.collect()}
    keys = residues.make_keys(128, 2)
    y = residues.request(keys, 5, 3, 9)
    for variant in ("ones", "squares", "blocks", "cached"):
        got = client.assemble(client.decode_bits(server.product(objects, {0: y}, keys.n, 16, variant, width=3), keys), 16)
        assert {r["row"]: bytes(r["obj"]) for r in got.collect()} == {r: stored[r, 3] for r in range(5)}, variant
    tiled = server.product_tiled(objects, client.request_frame(spark, keys, 5, 3, seed=9), keys.n, 2, 16)
    whole = server.product(objects, {0: y}, keys.n, 16)
    key = lambda df: sorted((r["row"], r["bit"], bytes(r["z"])) for r in df.collect())
    assert key(tiled) == key(whole)


def test_private_equals_clear(pois, asks):
    index, two = buckets.build_hilbert(pois), asks.orderBy("query_id").limit(2)
    key = lambda df: sorted((r["query_id"], r["d2"]) for r in df.collect())
    assert key(approx.nn(index, two, "private", k_bits=128)) == key(approx.nn(index, two, "clear"))


def test_recursive_fetch(spark):
    cells = spark.createDataFrame([(i % 4, i // 4, int(i % 3 == 0)) for i in range(16)], "row int, col int, v int")
    keys = residues.make_keys(128, 3)
    for i in (0, 5, 9):
        assert fetch.fetch_recursive(cells, keys, i % 4, i // 4, 4, 4)[0] == int(i % 3 == 0)


@pytest.mark.parametrize("kind", ["hilbert", "kd", "rtree"])
def test_bucket_bounds_and_accuracy(pois, asks, truth, kind):
    index = {"hilbert": buckets.build_hilbert, "kd": buckets.build_kd, "rtree": buckets.build_rtree}[kind](pois)
    sizes = [r["count"] for r in index.matrix.groupBy("col").count().collect()]
    assert sum(sizes) == index.n and max(sizes) <= index.t and len(sizes) <= index.t
    got = {r["query_id"]: r["d2"] for r in approx.nn(index, asks, "clear").collect()}
    assert got.keys() == truth.keys() and all(got[q] >= truth[q] for q in truth)
    assert np.mean([got[q] == truth[q] for q in truth]) > 0.7


def test_from_partition_refuses(pois):
    with pytest.raises(ValueError):
        buckets.from_partition(pois.withColumn("b", F.lit(1)), "b")


@pytest.mark.parametrize("g", [5, 12])
def test_grid_is_exact(pois, asks, truth, g):
    index = exact.build_grid(pois, g)
    got = {r["query_id"]: r["d2"] for r in exact.nn_grid(index, asks, "clear").collect()}
    assert got == truth
    assert {r["n"] for r in index.objects().select(F.length("obj").alias("n")).collect()} == {8 * index.pmax}


def _counted(spark, rows):
    """POIs that count how often their rows are made."""
    made = spark.sparkContext.accumulator(0)

    def count(batches):
        for batch in batches:
            made.add(batch.num_rows)
            yield batch

    return spark.createDataFrame(rows, "poi_id long, qx long, qy long").mapInArrow(count, "poi_id long, qx long, qy long"), made


SCATTERED = [(i, 1 + i % 50 * 40_000_000, 1 + i * 7919 % 50 * 40_000_000) for i in range(200)]


def test_owners_make_pois_once(spark):
    rows, made = _counted(spark, SCATTERED)
    voronoi.owners(voronoi.grid_boxes(spark, 4), rows, ["cell_row", "cell_col"]).collect()
    assert made.value == 200


def test_grid_makes_pois_once_and_reads_users_for_places(spark):
    rows, made = _counted(spark, SCATTERED)
    index = exact.build_grid(rows, 4)
    assert made.value == 200
    asks = spark.createDataFrame([(7, 5, 5), (8, 2_000_000_000, 3)], "query_id long, qx long, qy long")
    found = exact.nn_grid(index, asks, "clear")
    assert "BroadcastHashJoin" in found._jdf.queryExecution().executedPlan().toString()
    plain = {r["query_id"]: (r["poi_id"], r["d2"]) for r in baseline.nn_brute(spark.createDataFrame(SCATTERED, "poi_id long, qx long, qy long"), asks).collect()}
    assert {r["query_id"]: (r["poi_id"], r["d2"]) for r in found.collect()} == plain


def test_grid_private(pois, asks, truth):
    two = asks.orderBy("query_id").limit(1)
    got = exact.nn_grid(exact.build_grid(pois, 6), two, "private", 128).collect()
    assert all(r["d2"] == truth[r["query_id"]] for r in got) and len(got) == 1


def test_grid_private_answers_every_user(spark, sf, truth, monkeypatch):
    from privnn import queries

    monkeypatch.setattr(server, "BROADCAST_BYTES", 40 * 16 * 144)  # requests go in batches
    got = [tuple(r) for r in queries.QUERIES["nn_grid_private"](spark, sf).collect()]
    assert len(got) == len(truth) and dict(got) == truth


def test_many_numbers_are_tested_as_one_by_one():
    keys, rng = residues.make_keys(128, 3), random.Random(5)
    zs = [0, 1, keys.q1, keys.q1 - 1, *(rng.randrange(keys.n) for _ in range(500))]
    assert residues.squares(zs, keys) == [residues.is_square(z, keys, both=False) for z in zs]
    wide = residues.make_keys(256, 3)
    assert residues.squares(zs, wide) == [residues.is_square(z, wide, both=False) for z in zs]


def test_pruned_equals_brute(pois, asks, truth):
    assert {r["query_id"]: r["d2"] for r in baseline.nn_pruned(pois, asks).collect()} == truth


def test_coincident_pois(spark, sf):
    dup = poi.poi_set(spark, sf, "poi_dup")
    assert voronoi.max_coincident(dup).first()["most"] >= dup.count() // (50 * 31)


def test_miners_agree_and_plans_cover(pois):
    index = buckets.build_hilbert(pois)
    tx = mining.transactions(index.objects()).cache()
    a = mining.apriori(tx, 0.05, index.t * 64, block_cols=5)
    b = mining.fpgrowth(tx, 0.05, index.t * 64, 5)
    key = lambda df: {(tuple(r["cols"]), r["support"]) for r in df.collect()}
    assert key(a) == key(b) != set()
    got = plans.build(tx, a, 5).collect()
    for r in got:
        assert sum(r["parts"]) + r["rest"] == r["mask"] and all(x & y == 0 for i, x in enumerate(r["parts"]) for y in r["parts"][:i])
    with pytest.raises(ValueError):
        mining.apriori(tx, 0.05, index.t * 64, block_cols=5, max_sets=1)


def test_balance(pois):
    objects = buckets.build_hilbert(pois).objects()
    rows, ones = (parallel.balance(parallel.partition_rows(objects, 4, w)).first()["speedup"] for w in ("rows", "ones"))
    assert 2 < rows <= 4 and 3 < ones <= 4


def test_cloaking(spark, sf, pois):
    users = poi.users(spark, sf, "users_skew", 100)
    regions = cloaking.regions(users, 8).collect()
    assert sum(len(r["members"]) for r in regions) == 100 and all(len(r["members"]) >= 8 for r in regions)
    found = cloaking.answer(cloaking.candidates(cloaking.regions(users, 8), pois), cloaking.runs(users, 8))
    best = {r["query_id"]: r["d2"] for r in baseline.nn_brute(pois, users.withColumnRenamed("user_id", "query_id")).collect()}
    assert {r["user_id"]: r["d2"] for r in found.collect()} == best


def test_attack_shrinks(spark, sf):
    got = attack.intersect(attack.runs_at_ticks(attack.places_at_ticks(poi.moves(spark, sf), 6), 5)).collect()
    by = {}
    for r in sorted(got, key=lambda r: r["tick"]):
        assert r["suspects"] <= by.get(r["user_id"], r["suspects"])
        by[r["user_id"]] = r["suspects"]


def test_fit_recovers_a_curve(spark):
    df = spark.createDataFrame([(g, int(1e6 * (0.5 * g + 3 + 200 / g))) for g in (4, 8, 16, 32, 64)], "g int, comm_bits long")
    model = granularity.fit(df)
    assert np.allclose(model["c"], [0.5, 3, 200], rtol=1e-3)
    assert granularity.optimum(model) == round(math.sqrt(200 / 1.5)) and granularity.minimum(model) == 20


def test_scan_reads_two_columns(spark, sf):
    plan = poi.table(spark, sf, "orders").where("o_totalprice > 1000").select("o_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice,1000.0)]" in plan and "o_orderdate" not in plan


def test_boxes_by_rings_and_cells(pois, asks):
    """The nearest box by rings equals that of all boxes; the containing one is the only one."""
    rb, kd = buckets.build_rtree(pois), buckets.build_kd(pois)
    key = lambda df: sorted((r["query_id"], r["col"]) for r in df.collect())
    assert key(approx.nearest_box(rb.root, asks, rb.t, few=1)) == key(approx.nearest_box(rb.root, asks, rb.t))
    inside = asks.crossJoin(kd.root).where("qx >= xlo and qx < xhi and qy >= ylo and qy < yhi").withColumnRenamed("bucket", "col")
    assert key(approx.containing_box(kd.root, asks, kd.t)) == key(inside)


def test_next_key_of_a_large_root(pois, asks, monkeypatch):
    index = buckets.build_hilbert(pois)
    key = lambda df: sorted((r["query_id"], r["col"]) for r in df.collect())
    small = key(approx.choose_column(index, asks))
    monkeypatch.setattr(approx, "BROADCAST_ROOT", 1)
    assert key(approx.choose_column(index, asks)) == small


@pytest.mark.parametrize("quality", ["perimeter", "area"])
def test_distributed_rtree_cuts(pois, monkeypatch, quality):
    """Levels cut by distributed extents give the tree that one task gives."""
    key = lambda ix: sorted(tuple(r) for r in ix.root.collect())
    whole = key(buckets.build_rtree(pois, quality))
    monkeypatch.setattr(buckets, "LOCAL_ROWS", 300)
    monkeypatch.setattr(buckets, "BLOCK_ROWS", 100)
    assert key(buckets.build_rtree(pois, quality)) == whole


def test_rows_are_dealt_by_ones(pois):
    """The server's partitions hold whole rows, and about the same number of 1 bits each."""
    objects = buckets.build_hilbert(pois).objects()
    dealt = server.arranged(objects, 4).withColumn("part", F.spark_partition_id()).withColumn("ones", matrix.ones("obj"))
    per = [r["w"] for r in dealt.groupBy("part").agg(F.sum("ones").alias("w")).collect()]
    assert len(per) == 4 and max(per) < 1.3 * sum(per) / 4 and dealt.groupBy("row").agg(F.countDistinct("part").alias("c")).agg(F.max("c")).first()[0] == 1


def test_owners_against_a_fine_lattice(pois):
    """Witnesses are nearest to their owner, and no place of a lattice has a nearest POI that is no owner."""
    own = voronoi.owners(voronoi.grid_boxes(pois.sparkSession, 4), pois, ["cell_row", "cell_col"]).collect()
    xy = np.array([(r["qx"], r["qy"]) for r in pois.collect()], float)
    for r in own:
        assert np.hypot(r["qx"] - r["wx"], r["qy"] - r["wy"]) <= np.hypot(*(xy - (r["wx"], r["wy"])).T).min() + 100
    held = {}
    for r in own:
        held.setdefault((r["cell_row"], r["cell_col"]), set()).add((r["qx"], r["qy"]))
    side, step = poi.SIDE, poi.SIDE // 80
    for x in range(step // 2, side, step):
        for y in range(step // 2, side, step):
            best = tuple(int(v) for v in xy[np.hypot(*(xy - (x, y)).T).argmin()])
            near = {p for p in map(tuple, xy[np.hypot(*(xy - (x, y)).T) <= np.hypot(best[0] - x, best[1] - y) + 1e-3].astype(int).tolist())}
            assert held[(y - 1) * 4 // side, (x - 1) * 4 // side] & near


def test_owners_of_a_full_box():
    """100,000 sites around a box: those inside, and on its edges whoever is nearest, in time that grows with n log n."""
    import time

    rng = np.random.default_rng(3)
    x, y = rng.random((2, 100_000)) * 3e8
    start = time.monotonic()
    at, wx, wy = voronoi._pieces(x, y, (1e8, 1e8, 2e8, 2e8))
    assert time.monotonic() - start < 20
    held = set(at.tolist())
    assert held >= set(np.flatnonzero((np.abs(x - 1.5e8) <= 5e7) & (np.abs(y - 1.5e8) <= 5e7)).tolist())
    for v in np.linspace(1e8, 2e8, 50):
        for px, py in ((v, 1e8), (v, 2e8), (1e8, v), (2e8, v)):
            assert int(np.hypot(x - px, y - py).argmin()) in held
    for i, px, py in list(zip(at.tolist(), wx.tolist(), wy.tolist(), strict=True))[::97]:
        assert np.hypot(x[i] - px, y[i] - py) <= np.hypot(x - px, y - py).min() + 1


def test_few_sites_travel_for_a_full_box():
    """Of 50,000 sites only about the root of them are sent to be compared along the edges, and all owners are among them."""
    rng = np.random.default_rng(4)
    x, y = np.floor(rng.random((2, 50_000)) * poi.SIDE) + 1
    box = (3e8, 4e8, 1.9e9, 1.8e9)
    full = np.zeros((100, 100), bool)
    full[((x - 1) * 100 // poi.SIDE).astype(int), ((y - 1) * 100 // poi.SIDE).astype(int)] = True
    edges, _ = voronoi._edges(np.array([box]))
    _, site = voronoi._near_edges(x, y, edges, voronoi._cut(edges, voronoi._steps(full), 100_000), 100)
    assert len(site) < 3_000
    outside = (x < box[0]) | (x > box[2]) | (y < box[1]) | (y > box[3])
    owners = voronoi._pieces(x, y, box)[0]
    assert set(owners[outside[owners]].tolist()) <= set(site.tolist())


@pytest.mark.parametrize("g", [3, 16])
def test_owners_along_edges_equal_owners_by_joins(pois, monkeypatch, g):
    key, boxes = ["cell_row", "cell_col"], voronoi.grid_boxes(pois.sparkSession, g)
    rows = lambda: sorted((r["cell_row"], r["cell_col"], r["site_id"], r["n"]) for r in voronoi.owners(boxes, pois, key).collect())
    along = rows()
    monkeypatch.setattr(voronoi, "PIECES", 4)
    assert rows() == along and len(set(along)) == len(along)


def test_brute_force_beyond_its_bound_leaves_cells_out(pois, monkeypatch):
    asks = pois.limit(40).select(F.col("poi_id").alias("query_id"), (F.col("qx") + 5).alias("qx"), "qy")
    whole = {tuple(r) for r in baseline.nn_brute(pois, asks, 3).collect()}
    monkeypatch.setattr(baseline, "PAIRS", 10)
    monkeypatch.setattr(baseline, "BROADCAST_QUERIES", 100)
    assert {tuple(r) for r in baseline.nn_brute(pois, asks, 3).collect()} == whole


def test_least_shape_of_sizes_that_are_not_round():
    for n in range(5_000, 5_400, 7):
        for m in (1, 3, 64, 640):
            r, c = shape.best(n, m, "argmin")
            assert r * c >= n and shape.cost(c, r, m, 1) == min(shape.cost(-(-n // x), x, m, 1) for x in range(1, n + 1))


def test_sizes_are_read_from_orders(spark):
    from privnn import queries, workloads

    sf = "/root/testdata/sf0.001"
    orders = spark.read.parquet(f"{sf}/orders.parquet").count()
    assert queries.QUERIES["root_reveal"](spark, sf).agg(F.sum("n")).first()[0] == orders
    assert sum(workloads.recursion(spark, sf).select("n").distinct().toPandas()["n"]) <= orders


def test_toy_requests_cover_more_columns_than_they_name():
    from privnn.queries import costs

    assert costs._toy(20) == costs._Y[:20] and costs._toy(735) == costs._Y + [1] * 335


def test_replies_are_told_apart_beyond_the_columns_that_the_toy_request_names(spark):
    import duckdb

    from privnn.functions.residues import TOY
    from privnn.operators import compress
    from privnn.queries import costs

    y = costs._toy_whole(735)
    assert y[:400] == costs._Y and len(set(y)) == 735 and [j for j in range(735) if not residues.is_square(y[j], TOY)] == [costs.WANTED]
    for t in (20, 735):
        named = duckdb.sql(f"with sz as (select {t}::bigint t), {costs._YWHOLE} select col, yw.y::bigint from yw where col < {t} order by col").fetchall()
        assert named == list(enumerate(costs._toy_whole(t)))
    one = lambda r, c: (r, c, (1).to_bytes(8, "big"))
    cells = spark.createDataFrame([one(0, 400), one(1, 500), one(2, 734)], "row int, col int, obj binary")
    got = compress.distinct_bound(server.product(cells, {0: y}, TOY.n)).first()
    assert (got["replies"], got["distinct"]) == (192, 4)


def test_idle_movers_are_forgotten(spark, tmp_path):
    import time

    from privnn.streaming import moves as live

    path = str(tmp_path / "runs")
    schema = "user_id long, tick int, members array<long>"
    for part, rows in enumerate(([(1, 0, [1, 2, 3]), (1, 1, [1, 2])], [(2, 100, [2, 9])], [(2, 101, [2])], [(1, 102, [1, 7, 8])])):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{path}/part={part}")
        time.sleep(1.1)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)
    got = {(r["user_id"], r["tick"]): r["suspects"] for r in live.run(live.running_suspects(stream)).collect()}
    assert got == {(1, 0): 3, (1, 1): 2, (2, 100): 2, (2, 101): 1, (1, 102): 3}


def test_published_versions_stay(spark, pois, tmp_path):
    from privnn.operators import index as versions

    ix = buckets.build_hilbert(pois)
    versions.publish(ix, str(tmp_path / "ix"), 1)
    with pytest.raises(ValueError):
        versions.publish(ix, str(tmp_path / "ix"), 1)


def test_every_oracle_parses(sf):
    import duckdb

    from privnn import queries

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.ORACLES.items():
        con.execute(f"explain {sql}"), name
