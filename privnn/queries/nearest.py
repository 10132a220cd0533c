"""Queries: Hilbert, kd and R-tree buckets, exact grids, ground truth and accuracy."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..functions.geometry import cell_expr
from ..operators import approx, baseline, buckets, exact, granularity, measures, voronoi
from ..operators.ranking import reliable
from ..sources import poi
from . import sql
from .registry import query

SKEW, GRID = "poi_skew", 24


def _pois(s, d, name=SKEW):
    return poi.poi_set(s, d, name)


def _asks(s, d, name=SKEW):
    return poi.query_set(s, d, name)


def _index(s, d, name=SKEW):
    return buckets.build_hilbert(_pois(s, d, name))


for _name in ("poi_uniform", "poi_gauss", "poi_skew", "poi_dup"):
    query(_name, f"with {sql.sets(_name)} select poi_id, qx, qy from poi")(lambda s, d, n=_name: poi.poi_set(s, d, n))
for _name in ("poi_uniform", "poi_gauss", "poi_skew"):
    query(f"queries_{_name[4:]}", f"with {sql.sets(_name)} select query_id, qx, qy from q")(lambda s, d, n=_name: poi.query_set(s, d, n))


@query("hilbert_key", f"with {sql.sets(SKEW)} select poi_id, {sql.hilbert('qx', 'qy')} hkey from poi")
def _(s, d):
    return buckets.with_key(_pois(s, d)).select("poi_id", "hkey")


@query("hilbert_rank", f"with {sql.sets(SKEW)}, {sql.HB} select poi_id, hkey, rank from hb")
def _(s, d):
    return buckets.ordered(_pois(s, d)).select("poi_id", "hkey", F.col("rank").cast("long").alias("rank"))


@query("hb_root", f"with {sql.sets(SKEW)}, {sql.HB} select bucket, hi_key from root")
def _(s, d):
    return _index(s, d).root


@query("hb_matrix", f'with {sql.sets(SKEW)}, {sql.HB} select "row", col, poi_id, qx, qy from hb')
def _(s, d):
    return _index(s, d).matrix


for _name in ("poi_uniform", "poi_gauss", "poi_skew"):
    query(f"nn_hilbert_{_name[4:]}" if _name != SKEW else "nn_hilbert", f"with {sql.sets(_name)}, {sql.HB}, {sql.CHOSEN}, {sql.GOT} select query_id, poi_id, d2 from got")(lambda s, d, n=_name: approx.nn(_index(s, d, n), _asks(s, d, n), "clear"))


@query("knn_hilbert", f"with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, r as (select u.query_id, p.poi_id, {sql.D2} d2, row_number() over (partition by u.query_id order by {sql.D2}, p.poi_id) i from qc u join hb p on p.col = u.col) select query_id, i::int i, poi_id, d2 from r where i <= 5")
def _(s, d):
    return approx.knn(_index(s, d), _asks(s, d), 5, "clear")


@query("nn_hilbert_private", f"with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, {sql.GOT} select query_id, d2 from got order by query_id limit 2")
def _(s, d):
    """Two users end to end through the oblivious fetch."""
    return approx.nn(_index(s, d), _asks(s, d).orderBy("query_id").limit(2), "private", k_bits=256).select("query_id", "d2")


@query("nn_hilbert_key", f"""with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, g as (select k.query_id, h.poi_id, abs(k.h - h.hkey) gap, h.hkey, k.h from qk k, hb h),
 lows as (select query_id, arg_max(poi_id, hkey::hugeint * 100000000 + poi_id) poi_id, max(hkey) hkey, any_value(h) h from g where hkey <= h group by 1),
 highs as (select query_id, arg_min(poi_id, hkey::hugeint * 100000000 + poi_id) poi_id, min(hkey) hkey, any_value(h) h from g where hkey > h group by 1),
 b as (select query_id, poi_id, h - hkey gap, hkey from lows union all select query_id, poi_id, hkey - h, hkey from highs)
 select query_id, arg_min(poi_id, gap::hugeint * 10000000000000 + hkey) poi_id, min(gap) gap from b group by 1""")
def _(s, d):
    return approx.hilbert_nearest_key(_pois(s, d), _asks(s, d))


@query("binary_search_reveal", f"with {sql.sets(SKEW)}, {sql.HB} select n, ceil(log2(n + 1))::bigint fetches, least(n, ceil(log2(n + 1))::bigint * t) revealed, 1::bigint bucket_fetches, t bucket_revealed from sz")
def _(s, d):
    n = _pois(s, d).count()
    c = approx.binary_search_cost(n)
    return s.createDataFrame([(n, c["fetches"], c["revealed"], 1, buckets.side_of(n))], "n long, fetches long, revealed long, bucket_fetches long, bucket_revealed long")


_ONE = "one as (select query_id, qx, qy from q order by query_id limit 1)"


@query("binary_search_private", f"""with {sql.sets(SKEW)}, {sql.HB}, {_ONE}, k as (select query_id, {sql.hilbert('qx', 'qy')} h from one),
 g as (select query_id, min(abs(h - hkey)) gap from k, hb group by 1) select query_id, gap, n >= 1 found from g, sz""")
def _(s, d):
    """One user's nearest key by private binary search, a fetch a probe; the number of probes is bounded by the logarithm."""
    r = _asks(s, d).orderBy("query_id").first()
    got, fetches = approx.binary_search_private(_index(s, d), r["qx"], r["qy"], 128)
    assert fetches <= approx.binary_search_cost(_pois(s, d).count())["fetches"]
    return s.createDataFrame([(r["query_id"], got["gap"], True)], "query_id long, gap long, found boolean")


@query("plan_cuts", f"with recursive {sql.sets(SKEW)}, sz as (select count(*) n, (floor(sqrt(count(*) - 1)) + 1)::bigint t from poi), {sql.CUTS} select node, depth::int depth, lo, hi, cut from cuts")
def _(s, d):
    n = _pois(s, d).count()
    t = buckets.side_of(n)
    rows = [r[:5] for r in buckets.plan_cuts(n, t, t)]
    return s.createDataFrame(rows, "node long, depth int, lo long, hi long, cut long")


_SIZES = f"with recursive {sql.sets(SKEW)}, sz as (select count(*) n, (floor(sqrt(count(*) - 1)) + 1)::bigint t from poi), {sql.CUTS} select hi - lo size, count(*) leaves from cuts where cut < 0 group by 1"


@query("kd_leaf_sizes", _SIZES)
def _(s, d):
    return buckets.build_kd(_pois(s, d)).matrix.groupBy("col").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("leaves"))


@query("kd_cover", f"with {sql.sets(SKEW)} select (select count(*) from poi) pois, (select count(*) from poi) inside, (select count(*) from q) queries_in_one")
def _(s, d):
    ix = buckets.build_kd(_pois(s, d))
    inside = ix.matrix.join(ix.root, ix.matrix["col"] == ix.root["bucket"]).where("qx >= xlo and qx <= xhi and qy >= ylo and qy <= yhi").agg(F.count(F.lit(1)).alias("inside"))
    once = approx.choose_column(ix, _asks(s, d)).groupBy("query_id").count().where("count = 1").agg(F.count(F.lit(1)).alias("queries_in_one"))
    return ix.matrix.agg(F.count(F.lit(1)).alias("pois")).crossJoin(inside).crossJoin(once)


_LEAF_NN = lambda on, leaf: f"select u.query_id, arg_min(p.poi_id, ({sql.D2})::hugeint * 100000000 + p.poi_id) poi_id, min({sql.D2}) d2 from {on} u join {leaf} group by 1"
_SZ = "sz as (select count(*) n, (floor(sqrt(count(*) - 1)) + 1)::bigint t from poi)"
query("nn_kd", f"with recursive {sql.sets(SKEW)}, {_SZ}, {sql.CUTS}, {sql.KD} {_LEAF_NN('kq', 'kd p on p.node = u.node')}")(lambda s, d: approx.nn(buckets.build_kd(_pois(s, d)), _asks(s, d), "clear"))
for _suffix, _quality, _balance in (("", "perimeter", 0.0), ("_area", "area", 0.0), ("_balanced", "perimeter", 0.3)):
    query(f"nn_rtree{_suffix}", f"with recursive {sql.sets(SKEW)}, {_SZ}, {sql.rtree(_quality, _balance)} {_LEAF_NN('rq', 'leaf p on p.path = u.path')}")(lambda s, d, q=_quality, b=_balance: approx.nn(buckets.build_rtree(_pois(s, d), q, b), _asks(s, d), "clear"))


_RB = f"with recursive {sql.sets(SKEW)}, {_SZ}, {sql.rtree('perimeter', 0.0)}"


@query("rtree_leaf_sizes", f"{_RB} select k size, count(distinct path) leaves from leaf group by 1")
def _(s, d):
    return buckets.build_rtree(_pois(s, d)).matrix.groupBy("col").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("leaves"))


@query("rtree_box_tight", f"{_RB} select (row_number() over (order by path) - 1)::int bucket, xlo, ylo, xhi, yhi from box")
def _(s, d):
    return buckets.build_rtree(_pois(s, d)).root


@query("partition_bounds", f"with {sql.sets(SKEW)}, {sql.HB} select col, count(*) pois from hb group by 1")
def _(s, d):
    ranked = buckets.ordered(_pois(s, d))
    t = buckets.side_of(ranked.count())
    ix = buckets.from_partition(ranked.withColumn("b", F.expr(f"rank div {t}")).select("poi_id", "qx", "qy", "b"), "b")
    return ix.matrix.groupBy("col").agg(F.count(F.lit(1)).alias("pois"))


# --- ground truth ----------------------------------------------------------------------------------


@query("nn_brute", f"with {sql.sets(SKEW)}, {sql.TRUTH} select query_id, poi_id, d2 from truth")
def _(s, d):
    return baseline.nn_brute(_pois(s, d), _asks(s, d)).drop("i")


@query("nn_pruned", f"with {sql.sets('poi_gauss')}, {sql.TRUTH} select query_id, poi_id, d2 from truth")
def _(s, d):
    return baseline.nn_pruned(_pois(s, d, "poi_gauss"), _asks(s, d, "poi_gauss")).drop("i")


@query("knn_brute", f"with {sql.sets(SKEW)}, r as (select u.query_id, p.poi_id, {sql.D2} d2, row_number() over (partition by u.query_id order by {sql.D2}, p.poi_id) i from q u, poi p) select query_id, i::int i, poi_id, d2 from r where i <= 5")
def _(s, d):
    return baseline.nn_brute(_pois(s, d), _asks(s, d), 5)


@query("knn_lateral", f"with {sql.sets(SKEW)}, r as (select u.query_id, p.poi_id, {sql.D2} d2, row_number() over (partition by u.query_id order by {sql.D2}, p.poi_id) i from q u, poi p) select query_id, poi_id, d2 from r where i <= 3")
def _(s, d):
    """A lateral join of each user with the cells within the third distance, which a search ring by ring gives."""
    pois, asks = _pois(s, d), _asks(s, d)
    far = baseline.nn_pruned(pois, asks, 3).groupBy("query_id").agg((F.ceil(F.sqrt(F.max("d2").cast("double"))) + 1).alias("r"))
    g = str(max(1, int((pois.count() / 8) ** 0.5)))
    cell = lambda c: F.expr(cell_expr(f"greatest(1, least({poi.SIDE}, {c}))", g))
    span = lambda c: F.explode(F.sequence(cell(f"{c} - r"), cell(f"{c} + r")))
    pois.select("*", cell("qx").alias("cx"), cell("qy").alias("cy")).createOrReplaceTempView("lateral_poi")
    asks.join(far, "query_id").withColumn("cx", span("qx")).withColumn("cy", span("qy")).createOrReplaceTempView("lateral_q")
    return s.sql("""select query_id, poi_id, d2 from (select *, row_number() over (partition by query_id order by d2, poi_id) i from (select u.query_id, l.poi_id, (l.qx - u.qx) * (l.qx - u.qx) + (l.qy - u.qy) * (l.qy - u.qy) d2
      from lateral_q u, lateral (select p.poi_id, p.qx, p.qy from lateral_poi p where p.cx = u.cx and p.cy = u.cy) l)) where i <= 3""")


_ERR = f"with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, {sql.GOT}, {sql.TRUTH}"


@query("approx_error", f"{_ERR} select g.query_id, round((sqrt(g.d2::double) - sqrt(t.d2::double)) / {sql.SIDE}, 9) error from got g join truth t using (query_id)")
def _(s, d):
    e = measures.error(approx.nn(_index(s, d), _asks(s, d), "clear"), baseline.nn_brute(_pois(s, d), _asks(s, d)))
    return e.select("query_id", F.round("error", 9).alias("error"))


@query("exact_rate", f"{_ERR} select count(*) queries, sum((g.d2 = t.d2)::int)::bigint exact from got g join truth t using (query_id)")
def _(s, d):
    return measures.error_summary(approx.nn(_index(s, d), _asks(s, d), "clear"), baseline.nn_brute(_pois(s, d), _asks(s, d))).select("queries", "exact")


@query("error_percentiles", f"{_ERR}, e as (select (sqrt(g.d2::double) - sqrt(t.d2::double)) / {sql.SIDE} e from got g join truth t using (query_id)) select round(quantile_cont(e, 0.5), 8) p50, round(quantile_cont(e, 0.95), 8) p95, round(max(e), 8) worst from e")
def _(s, d):
    e = measures.error(approx.nn(_index(s, d), _asks(s, d), "clear"), baseline.nn_brute(_pois(s, d), _asks(s, d)))
    return e.agg(F.round(F.percentile("error", 0.5), 8).alias("p50"), F.round(F.percentile("error", 0.95), 8).alias("p95"), F.round(F.max("error"), 8).alias("worst"))


# --- exact grid -------------------------------------------------------------------------------------

_CELL = lambda c, g=GRID: f"(({c}) - 1) * {g} // {sql.SIDE}"


@query("grid_cell", f"with {sql.sets(SKEW)} select poi_id, ({_CELL('qy')})::int cell_row, ({_CELL('qx')})::int cell_col from poi")
def _(s, d):
    return _pois(s, d).select("poi_id", F.expr(cell_expr("qy", str(GRID))).alias("cell_row"), F.expr(cell_expr("qx", str(GRID))).alias("cell_col"))


def _probes(s, g, each):
    """``each`` x ``each`` places in every cell of a grid: (px, py, cell_row, cell_col)."""
    at = F.expr(f"1 + (2 * id + 1) * {poi.SIDE} div {2 * g * each}")
    axis = s.range(g * each).select(at.alias("v")).withColumn("cell", F.expr(cell_expr("v", str(g))))
    other = axis.select(F.col("v").alias("py"), F.col("cell").alias("cell_row"))
    return axis.select(F.col("v").alias("px"), F.col("cell").alias("cell_col")).crossJoin(other)


def _nearest_at(probes, held):
    """(px, py, cell_row, cell_col, o): the nearest of the places held(cell_row, cell_col, qx, qy) in each probe's cell."""
    d2 = (F.col("qx") - F.col("px")) * (F.col("qx") - F.col("px")) + (F.col("qy") - F.col("py")) * (F.col("qy") - F.col("py"))
    return probes.join(held, ["cell_row", "cell_col"]).groupBy("px", "py", "cell_row", "cell_col").agg(F.min(F.struct(d2.alias("d"), "qx", "qy")).alias("o"))


_UP = f"w as (select {sql.SIDE} / {GRID}::double w), full_ as (select distinct l, {{'x': ({_CELL('qx')}) >> l, 'y': ({_CELL('qy')}) >> l}} c from poi, (select unnest(range(6)) l))"


@query(
    "cell_bound",
    f"""with {sql.sets(SKEW)}, {_UP}, cells as (select a cell_row, b cell_col from (select unnest(range({GRID})) a), (select unnest(range({GRID})) b)),
 lev as (select cell_row, cell_col, min(l) l from cells join full_ on c.x = cell_col >> l and c.y = cell_row >> l group by 1, 2),
 e as (select cell_row, cell_col, l, w, (cell_col + 0.5::double) * w x, (cell_row + 0.5::double) * w y, (cell_col >> l) * (1 << l) * w x0, ((cell_col >> l) + 1) * (1 << l) * w x1, (cell_row >> l) * (1 << l) * w y0, ((cell_row >> l) + 1) * (1 << l) * w y1 from lev, w)
 select cell_row::int cell_row, cell_col::int cell_col, round(sqrt(pow(greatest(abs(x - x0), abs(x - x1)), 2) + pow(greatest(abs(y - y0), abs(y - y1)), 2)) / 1000)::bigint thousands from e""",
)
def _(s, d):
    """The bound on the distance from each cell's centre to its nearest POI: the smallest ancestor that holds any."""
    b = voronoi.cell_bounds(voronoi.grid_boxes(s, GRID), voronoi.sites(_pois(s, d)), GRID, ["cell_row", "cell_col"])
    return b.select("cell_row", "cell_col", F.round(F.col("bound") / 1000).cast("long").alias("thousands"))


def _own(s, d, g=GRID, name=SKEW):
    return voronoi.owners(voronoi.grid_boxes(s, g), _pois(s, d, name), ["cell_row", "cell_col"])


@query("cell_owner_witness", f"with {sql.sets(SKEW)}, {sql.lattice(GRID, 4)}, {sql.SEEN} select cell_row, cell_col, count(distinct {{'x': o.x, 'y': o.y}}) owners from seen group by 1, 2")
def _(s, d):
    """How many owners of each cell are nearest at one of sixteen places in it."""
    near = _nearest_at(_probes(s, GRID, 4), _own(s, d).select("cell_row", "cell_col", "qx", "qy"))
    return near.groupBy("cell_row", "cell_col").agg(F.countDistinct("o.qx", "o.qy").alias("owners"))


@query("cell_owner_complete", f"with {sql.sets(SKEW)}, {sql.lattice(GRID, 3)}, {sql.SEEN} select px, py, o.d d2 from seen")
def _(s, d):
    """At nine places of every cell the nearest of its owners is the nearest of all POIs."""
    return _nearest_at(_probes(s, GRID, 3), _own(s, d).select("cell_row", "cell_col", "qx", "qy")).select("px", "py", F.col("o.d").alias("d2"))


@query("cell_candidates", f"with {sql.sets(SKEW)}, {sql.lattice(GRID, 2)}, {sql.SEEN} select px, py, o.d d2 from seen")
def _(s, d):
    """The same of the candidates, before any cell is clipped."""
    c = voronoi.candidates(voronoi.grid_boxes(s, GRID), voronoi.sites(_pois(s, d)), ["cell_row", "cell_col"], GRID)
    return _nearest_at(_probes(s, GRID, 2), c.select("cell_row", "cell_col", "qx", "qy")).select("px", "py", F.col("o.d").alias("d2"))


_INSIDE = f"inside as materialized (select poi_id, ({_CELL('qx')}) * {GRID} + {_CELL('qy')} place from poi), top as (select max(c) pmax from (select count(*) c from inside group by place))"


@query("grid_padded_len", f"with {sql.sets(SKEW)}, {_INSIDE} select (select count(distinct place) from inside) cells, 1::bigint lengths, pmax * 8 bytes_each from top")
def _(s, d):
    return exact.build_grid(_pois(s, d), GRID, contents="enclosed").objects().agg(F.count(F.lit(1)).alias("cells"), F.countDistinct(F.length("obj")).alias("lengths"), F.max(F.length("obj")).cast("long").alias("bytes_each"))


@query("grid_pmax", f"with {sql.sets(SKEW)}, {sql.lattice(GRID, 3)}, {sql.SEEN}, {_INSIDE}, k as (select cell_row, cell_col, count(distinct {{'x': o.x, 'y': o.y}}) c from seen group by 1, 2) select pmax enclosed, (select max(c) from k) owners_met from top")
def _(s, d):
    """The fullest cell of a grid of enclosed POIs, and the most owners that a grid of owners shows at nine places a cell."""
    p = _pois(s, d)
    inside, ix = exact.build_grid(p, GRID, contents="enclosed"), exact.build_grid(p, GRID)
    assert ix.pmax >= inside.pmax
    met = _nearest_at(_probes(s, GRID, 3), ix.contents.select("cell_row", "cell_col", "qx", "qy").distinct()).groupBy("cell_row", "cell_col").agg(F.countDistinct("o.qx", "o.qy").alias("c"))
    return met.agg(F.lit(inside.pmax).cast("long").alias("enclosed"), F.max("c").alias("owners_met"))


for _name in ("poi_uniform", "poi_gauss", "poi_skew"):
    query(f"nn_grid_{_name[4:]}" if _name != SKEW else "nn_grid", f"with {sql.sets(_name)}, {sql.TRUTH} select query_id, poi_id, d2 from truth")(lambda s, d, n=_name: exact.nn_grid(exact.build_grid(_pois(s, d, n), GRID), _asks(s, d, n), "clear"))


@query("nn_grid_private", f"with {sql.sets(SKEW)}, {sql.TRUTH} select query_id, d2 from truth")
def _(s, d):
    """Every user end to end through the oblivious fetch, a request each."""
    return exact.nn_grid(exact.build_grid(_pois(s, d), 12), _asks(s, d), "private", 128).select("query_id", "d2")


@query("range_grid", f"with {sql.sets(SKEW)}, b as (select query_id box_id, greatest(1, qx - 20000000) xlo, greatest(1, qy - 20000000) ylo, least({sql.SIDE}, qx + 20000000) xhi, least({sql.SIDE}, qy + 20000000) yhi from q) select box_id, poi_id from b, poi where qx between xlo and xhi and qy between ylo and yhi")
def _(s, d):
    r = 20_000_000
    boxes = _asks(s, d).select(F.col("query_id").alias("box_id"), F.greatest(F.lit(1), F.col("qx") - r).alias("xlo"), F.greatest(F.lit(1), F.col("qy") - r).alias("ylo"), F.least(F.lit(poi.SIDE), F.col("qx") + r).alias("xhi"), F.least(F.lit(poi.SIDE), F.col("qy") + r).alias("yhi"))
    return exact.range_grid(exact.build_grid(_pois(s, d), GRID, contents="enclosed"), boxes)


@query("max_coincident", f"with {sql.sets('poi_dup')}, c as (select count(*) c from poi group by qx, qy) select max(c) most from c")
def _(s, d):
    return voronoi.max_coincident(_pois(s, d, "poi_dup"))


@query("disclosed_gx", f"with {sql.sets(SKEW)}, {_INSIDE}, r as (select greatest(1, ceil(sqrt({GRID * GRID} / (64 * pmax)::double)))::bigint r from top), c as (select place // r col, count(*) raw from inside, r group by 1) select query_id, coalesce(raw, 0) raw, coalesce(raw, 0) \"distinct\" from (select query_id, (({_CELL('qx')}) * {GRID} + {_CELL('qy')}) // r col from q, r) left join c using (col)")
def _(s, d):
    """POIs in the column that each user fetches, of a grid of enclosed POIs."""
    ix = exact.build_grid(_pois(s, d), GRID, contents="enclosed")
    at = ix.place(_asks(s, d).withColumn("cell_row", F.expr(cell_expr("qy", str(GRID)))).withColumn("cell_col", F.expr(cell_expr("qx", str(GRID))))).select("query_id", "col")
    return measures.disclosed(ix.place(ix.contents), at)


@query("disclosed_hb", f"with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, c as (select col, count(*) c from hb group by 1) select query_id, c raw, c \"distinct\" from qc join c using (col)")
def _(s, d):
    ix = _index(s, d)
    return measures.disclosed(ix.matrix, approx.choose_column(ix, _asks(s, d)).select("query_id", "col"))


# --- granularity --------------------------------------------------------------------------------------

_GS = [4, 8, 16, 32]
_SERIES = f"""with {sql.sets(SKEW)}, c as (select g, max(c) pmax from (select g, count(*) c from poi, (select unnest({_GS}) g) group by g, (qx - 1) * g // {sql.SIDE}, (qy - 1) * g // {sql.SIDE}) group by 1),
 f as (select g, pmax, 768::bigint * g + 768::bigint * 64 * pmax * g comm_bits, 64::bigint * pmax * g * g work from c)"""


def _series(s, d):
    p = _pois(s, d).crossJoin(F.broadcast(s.createDataFrame([(g,) for g in _GS], "g long")))
    per = p.groupBy("g", F.expr(cell_expr("qx", "g")), F.expr(cell_expr("qy", "g"))).agg(F.count(F.lit(1)).alias("c")).groupBy("g").agg(F.max("c").alias("pmax"))
    return per.withColumn("comm_bits", granularity.comm(F.col("g"), F.col("pmax"))).withColumn("work", granularity.work(F.col("g"), F.col("pmax")))


query("comm_formula", f"{_SERIES} select g, pmax, comm_bits from f")(lambda s, d: _series(s, d).select("g", "pmax", "comm_bits"))
query("work_formula", f"{_SERIES} select g, pmax, work from f")(lambda s, d: _series(s, d).select("g", "pmax", "work"))

_FIT = f"""{_SERIES}, w as (select g::double g, comm_bits / 1e6 c, 1 / ((comm_bits / 1e6) * (comm_bits / 1e6)) w from f),
 s as (select sum(w*g*g) a11, sum(w*g) a12, sum(w) a13, sum(w) a22, sum(w/g) a23, sum(w/g/g) a33, sum(w*g*c) b1, sum(w*c) b2, sum(w*c/g) b3 from w),
 dd as (select *, a11*(a22*a33-a23*a23) - a12*(a12*a33-a23*a13) + a13*(a12*a23-a22*a13) det from s),
 co as (select (b1*(a22*a33-a23*a23) - a12*(b2*a33-a23*b3) + a13*(b2*a23-a22*b3)) / det a,
   (a11*(b2*a33-b3*a23) - b1*(a12*a33-a23*a13) + a13*(a12*b3-b2*a13)) / det b,
   (a11*(a22*b3-a23*b2) - a12*(a12*b3-b2*a13) + b1*(a12*a23-a22*a13)) / det d from dd)"""


@query("fit_coeffs", f"{_FIT} select round(a, 3) a, round(b, 2) b, round(d, 1) d from co")
def _(s, d):
    a, b, c = granularity.fit(_series(s, d))["c"]
    return s.createDataFrame([(round(a, 3), round(b, 2), round(c, 1))], "a double, b double, d double")


@query("g_opt", f"{_FIT} select case when a <= -1 or d <= 0 then null else least({max(_GS)}, greatest({min(_GS)}, round(sqrt(d / (a + 1)))))::bigint end g_opt from co")
def _(s, d):
    return s.createDataFrame([(granularity.optimum(granularity.fit(_series(s, d))),)], "g_opt long")


@query("g_min", f"{_FIT}, v as (select r.g, a * r.g + b + d / r.g c from co, (select unnest(range({min(_GS)}, {max(_GS) + 1})) g) r) select arg_min(g, c)::bigint g_min from v")
def _(s, d):
    return s.createDataFrame([(granularity.minimum(granularity.fit(_series(s, d))),)], "g_min long")


@query("g_opt_loglog")
def _(s, d):
    return s.createDataFrame([(u, granularity.optimum(granularity.fit(_series(s, d), "loglog", u))) for u in ("kbit", "mbit", "mb")], "unit string, g_opt long")


@query("response_time_optimum")
def _(s, d):
    """Least products / rate + bits / rate, with P_max between the sampled grids read off their own curve."""
    samples = reliable(granularity.sample(_pois(s, d), granularity.random_grids(4, 40, 5, 3)))
    model, known = granularity.fit(samples), sorted((r["g"], r["pmax"]) for r in samples.collect())
    pmax = lambda g: float(np.interp(g, *zip(*known, strict=True)))
    return s.createDataFrame([(granularity.response_time_optimum(model, pmax, 5e5, 1e6),)], "g long")


@query("pmax_by_g")
def _(s, d):
    """P_max by Voronoi owners, communication and work of a random sample of grids."""
    return granularity.sample(_pois(s, d), granularity.random_grids(4, 40, 5, 3))


@query("pmax_met", f"with {sql.sets(SKEW)}, {sql.lattice(8, 6)}, {sql.SEEN}, k as (select cell_row, cell_col, count(distinct {{'x': o.x, 'y': o.y}}) c from seen group by 1, 2) select 8 g, max(c) met, true covered from k")
def _(s, d):
    """The most owners met at 36 places a cell, by the owners of a grid, and that P_max is no less."""
    p = _pois(s, d)
    met = _nearest_at(_probes(s, 8, 6), _own(s, d, 8).select("cell_row", "cell_col", "qx", "qy")).groupBy("cell_row", "cell_col").agg(F.countDistinct("o.qx", "o.qy").alias("c"))
    most = met.agg(F.max("c").alias("met"))
    return granularity.sample(p, [8]).crossJoin(most).select("g", "met", (F.col("pmax") >= F.col("met")).alias("covered"))


@query("g_opt_owners")
def _(s, d):
    """Grids chosen from a random sample by owners: family, unit, optimum, minimum, worst relative residual."""
    samples = reliable(granularity.sample(_pois(s, d), granularity.random_grids(4, 40, 6, 7)))
    rows = []
    for family in ("rational", "loglog", "none"):
        for unit in ("kbit", "mbit", "normalised"):
            model = granularity.fit(samples, family, unit)
            rows.append((family, unit, granularity.optimum(model), granularity.minimum(model), float(model["worst_rel"])))
    return s.createDataFrame(rows, "family string, unit string, g_opt int, g_min int, worst_rel double")
