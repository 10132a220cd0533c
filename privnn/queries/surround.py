"""Queries: the surrounding operators, SQL surface, sources, sinks and streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import codec, sqlfunctions
from ..operators import approx, buckets, server
from ..sources import poi, synthetic
from ..streaming import moves as live
from . import sql
from .costs import _SURV, _runs, scratch
from .nearest import GRID, SKEW, _asks, _index, _own, _pois
from .registry import query

_S = f"with {sql.sets(SKEW)}"
_HB = f"{_S}, {sql.HB}"
_C = lambda c, g=GRID: f"(({c}) - 1) * {g} // {sql.SIDE}"


@query("scan_orders_box", "select o_orderkey, o_totalprice from orders where o_totalprice between 100000 and 200000 and o_orderdate >= timestamp '1996-01-01'")
def _(s, d):
    return poi.table(s, d, "orders").where("o_totalprice between 100000 and 200000 and o_orderdate >= timestamp_ntz '1996-01-01 00:00:00'").select("o_orderkey", "o_totalprice")


for _f in ("csv", "json", "orc", "parquet"):
    def _trip(s, d, fmt=_f):
        path, p = scratch(s, f"trip-{fmt}"), _pois(s, d)
        p.write.format(fmt).mode("overwrite").save(path)
        return s.read.schema("poi_id long, qx long, qy long").format(fmt).load(path)

    query(f"io_roundtrip_{_f}", f"{_S} select poi_id, qx, qy from poi")(_trip)


@query("io_roundtrip_text", f"{_S} select count(*) \"lines\" from poi")
def _(s, d):
    path = scratch(s, "trip-text")
    _pois(s, d).select(F.concat_ws(",", "poi_id", "qx", "qy").alias("value")).write.text(path)
    return s.read.text(path).agg(F.count(F.lit(1)).alias("lines"))


def _orders(s, d):
    """As many synthetic POIs as there are priced orders."""
    return poi.table(s, d, "orders").agg(F.count("o_totalprice")).first()[0]


query("synth_uniform", "select count(o_totalprice) n, true inside from orders")(lambda s, d: synthetic.synthetic(s, "uniform", _orders(s, d)).agg(F.count(F.lit(1)).alias("n"), ((F.min("qx") >= 1) & (F.max("qy") <= poi.SIDE)).alias("inside")))
query("synth_gauss", "select count(o_totalprice) n, true inside from orders")(lambda s, d: synthetic.synthetic(s, "gauss", _orders(s, d), partitions=16).agg(F.count(F.lit(1)).alias("n"), ((F.min("qx") >= 1) & (F.max("qy") <= poi.SIDE)).alias("inside")))


@query("poi_encode", f"{_S} select poi_id, lpad(hex(qx), 8, '0') || lpad(hex(qy), 8, '0') obj from poi")
def _(s, d):
    return _pois(s, d).select("poi_id", F.hex(codec.encode(F.col("qx"), F.col("qy"))).alias("obj"))


@query("poi_decode", f"{_S} select poi_id, qx, qy from poi")
def _(s, d):
    o = _pois(s, d).select("poi_id", codec.encode(F.col("qx"), F.col("qy")).alias("o"))
    return o.select("poi_id", codec.decode_x(F.col("o")).alias("qx"), codec.decode_y(F.col("o")).alias("qy"))


@query("poi_bits", f"{_S} select poi_id, bit_count(qx) + bit_count(qy) ones from poi")
def _(s, d):
    from ..operators.matrix import ones

    return _pois(s, d).select("poi_id", codec.encode(F.col("qx"), F.col("qy")).alias("obj")).select("poi_id", ones().cast("int").alias("ones"))


@query("ones_per_plane", f"{_S} select b::int bit, sum((((qx * 4294967296 + qy) >> (63 - b)) & 1))::bigint ones from poi, (select unnest(range(64)) b) group by 1")
def _(s, d):
    return _pois(s, d).select(F.posexplode(codec.bit_list(codec.encode(F.col("qx"), F.col("qy")))).alias("bit", "v")).groupBy("bit").agg(F.sum("v").alias("ones"))


query("poi_in_box", f"{_S} select poi_id from poi where qx between 1 and 300000000 and qy between 500000000 and 900000000")(lambda s, d: _pois(s, d).where("qx between 1 and 300000000 and qy between 500000000 and 900000000").select("poi_id"))
query("poi_in_circle", f"{_S} select poi_id from poi where (qx - 200000000) * (qx - 200000000) + (qy - 1000000000) * (qy - 1000000000) <= 40000000000000000")(lambda s, d: _pois(s, d).where("(qx - 200000000) * (qx - 200000000) + (qy - 1000000000) * (qy - 1000000000) <= 40000000000000000").select("poi_id"))


@query("poi_customer_nation", f"with {sql.sets('poi_uniform')} select n_name, count(*) pois from poi join orders on o_orderkey = poi_id join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey group by 1")
def _(s, d):
    t = lambda n: poi.table(s, d, n)
    j = _pois(s, d, "poi_uniform").join(t("orders").select("o_orderkey", "o_custkey"), F.col("poi_id") == F.col("o_orderkey")).join(t("customer").select("c_custkey", "c_nationkey"), F.col("c_custkey") == F.col("o_custkey"))
    return j.join(t("nation"), F.col("n_nationkey") == F.col("c_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("pois"))


@query("poi_rollup_region_nation", f"with {sql.sets('poi_uniform')} select r_name, n_name, count(*) pois from poi join orders on o_orderkey = poi_id join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by rollup (r_name, n_name)")
def _(s, d):
    t = lambda n: poi.table(s, d, n)
    j = _pois(s, d, "poi_uniform").join(t("orders").select("o_orderkey", "o_custkey"), F.col("poi_id") == F.col("o_orderkey")).join(t("customer").select("c_custkey", "c_nationkey"), F.col("c_custkey") == F.col("o_custkey"))
    j = j.join(t("nation"), F.col("n_nationkey") == F.col("c_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("pois"))


for _h in ("broadcast", "merge", "shuffle_hash"):
    query(f"join_{_h}", f"{_S} select e.event_type, count(*) pois from poi join events e on e.event_id = poi_id group by 1")(lambda s, d, h=_h: _pois(s, d).join(poi.table(s, d, "events").select("event_id", "event_type").hint(h), F.col("event_id") == F.col("poi_id")).groupBy("event_type").agg(F.count(F.lit(1)).alias("pois")))


@query("range_join_hilbert", f"{_HB}, {sql.CHOSEN} select query_id, col from qc")
def _(s, d):
    return approx.choose_column(_index(s, d), _asks(s, d)).select("query_id", "col")


@query("point_in_leaf", f"{_S} select count(*) queries, 1::bigint each from q")
def _(s, d):
    ix = buckets.build_kd(_pois(s, d))
    return approx.choose_column(ix, _asks(s, d)).groupBy("query_id").agg(F.count(F.lit(1)).alias("c")).agg(F.count(F.lit(1)).alias("queries"), F.max("c").alias("each"))


_REACH = 20_000_000
_CO = f"with {sql.MOVES} select a.event_id a, b.event_id b from mv a join mv b on a.event_id < b.event_id and a.user_id <> b.user_id and abs(a.qx - b.qx) <= {_REACH} and abs(a.qy - b.qy) <= {_REACH} and b.ts between a.ts - interval 10 minutes and a.ts + interval 10 minutes"


@query("colocated_users", _CO)
def _(s, d):
    """Interval join: time bins, each move in its own and the next two, then exact conditions."""
    m = poi.moves(s, d).withColumn("bin", F.expr("cast(unix_timestamp(cast(ts as timestamp)) div 600 as long)"))
    a = m.select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("qx").alias("xa"), F.col("qy").alias("ya"), "bin")
    b = m.select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("qx").alias("xb"), F.col("qy").alias("yb"), F.explode(F.array(F.col("bin") - 1, "bin", F.col("bin") + 1)).alias("bin"))
    return a.join(b, "bin").where(f"a < b and ua <> ub and abs(xa - xb) <= {_REACH} and abs(ya - yb) <= {_REACH} and tb between ta - interval 10 minutes and ta + interval 10 minutes").select("a", "b")


query("cells_with_owner", f"select {GRID * GRID}::bigint cells")(lambda s, d: _own(s, d).select("cell_row", "cell_col").distinct().agg(F.count(F.lit(1)).alias("cells")))


@query("never_disclosed", f"{_HB}, {sql.CHOSEN} select poi_id from hb where col not in (select col from qc)")
def _(s, d):
    ix = _index(s, d)
    return ix.matrix.join(approx.choose_column(ix, _asks(s, d)).select("col"), "col", "left_anti").select("poi_id")


@query("disclosed_union", f"{_HB}, {sql.CHOSEN} select poi_id from hb where col in (select col from qc)")
def _(s, d):
    ix = _index(s, d)
    return ix.matrix.join(approx.choose_column(ix, _asks(s, d)).select("col").distinct(), "col", "left_semi").select("poi_id")


@query("grid_minus_sampled", f"{_S}, a as (select x cx, y cy from (select unnest(range({GRID})) x), (select unnest(range({GRID})) y)) select cx, cy from a except select {_C('qx')}, {_C('qy')} from poi where (poi_id * 2654435761) % 1000 < 500")
def _(s, d):
    all_ = s.range(GRID * GRID).select((F.col("id") % GRID).alias("cx"), F.expr(f"id div {GRID}").alias("cy"))
    return all_.exceptAll(_pois(s, d).where("(poi_id * 2654435761) % 1000 < 500").select(F.expr(f"(qx - 1) * {GRID} div {poi.SIDE}").alias("cx"), F.expr(f"(qy - 1) * {GRID} div {poi.SIDE}").alias("cy")).distinct())


query("leaf_stats", f"{_HB} select col, count(*) pois, min(qx) xlo, max(qy) yhi from hb group by 1")(lambda s, d: _index(s, d).matrix.groupBy("col").agg(F.count(F.lit(1)).alias("pois"), F.min("qx").alias("xlo"), F.max("qy").alias("yhi")))
query("distinct_cells", f"{_S} select count(distinct (({_C('qx')}) * {GRID} + {_C('qy')})) cells from poi")(lambda s, d: _pois(s, d).agg(F.countDistinct(F.expr(f"((qx - 1) * {GRID} div {poi.SIDE}) * {GRID} + (qy - 1) * {GRID} div {poi.SIDE}")).alias("cells")))
query("distinct_cells_approx")(lambda s, d: _pois(s, d).agg(F.approx_count_distinct(F.expr(f"((qx - 1) * {GRID} div {poi.SIDE}) * {GRID} + (qy - 1) * {GRID} div {poi.SIDE}")).alias("cells")))
query("disclosure_cube", "select event_type, part, count(*) moves from (select event_type, (hour(ts) % 4)::int part from events) group by cube (event_type, part)")(lambda s, d: poi.table(s, d, "events").select("event_type", (F.hour("ts") % 4).alias("part")).cube("event_type", "part").agg(F.count(F.lit(1)).alias("moves")))
query("grouping_sets", "select event_type, part, count(*) moves from (select event_type, (hour(ts) % 4)::int part from events) group by grouping sets ((event_type), (part))")(lambda s, d: poi.table(s, d, "events").selectExpr("event_type", "hour(ts) % 4 part").groupingSets([[F.col("event_type")], [F.col("part")]], "event_type", "part").agg(F.count(F.lit(1)).alias("moves")))


@query("grid_table_pivot", f"{_S} select (qx - 1) * 4 // {sql.SIDE} cx, count(*) filter (where (qy - 1) * 2 // {sql.SIDE} = 0) c0, count(*) filter (where (qy - 1) * 2 // {sql.SIDE} = 1) c1 from poi group by 1")
def _(s, d):
    p = _pois(s, d).select(F.expr(f"(qx - 1) * 4 div {poi.SIDE}").alias("cx"), F.expr(f"(qy - 1) * 2 div {poi.SIDE}").alias("cy"))
    return p.groupBy("cx").pivot("cy", [0, 1]).count().select("cx", F.coalesce("0", F.lit(0)).alias("c0"), F.coalesce("1", F.lit(0)).alias("c1"))


@query("unpivot_extent", f"{_S} select 'qx' axis, min(qx) lo from poi union all select 'qy', min(qy) from poi")
def _(s, d):
    return _pois(s, d).agg(F.min("qx").alias("qx"), F.min("qy").alias("qy")).unpivot([], ["qx", "qy"], "axis", "lo")


@query("hilbert_gap", f"{_HB} select poi_id, hkey - lag(hkey) over (partition by col order by rank) gap from hb")
def _(s, d):
    ix = buckets.ordered(_pois(s, d))
    t = buckets.side_of(ix.count())
    return ix.withColumn("col", F.expr(f"rank div {t}")).select("poi_id", (F.col("hkey") - F.lag("hkey").over(Window.partitionBy("col").orderBy("rank"))).alias("gap"))


_BOXW = '(partition by col order by "row" rows between unbounded preceding and current row)'
query("running_box", f'{_HB} select poi_id, min(qx) over {_BOXW} xlo, max(qx) over {_BOXW} xhi from hb')(lambda s, d: (lambda w: _index(s, d).matrix.select("poi_id", F.min("qx").over(w).alias("xlo"), F.max("qx").over(w).alias("xhi")))(Window.partitionBy("col").orderBy("row").rowsBetween(Window.unboundedPreceding, 0)))
query("ones_running", f'{_HB} select poi_id, sum(bit_count(qx) + bit_count(qy)) over (partition by "row" order by col)::bigint ones from hb')(lambda s, d: _index(s, d).matrix.select("poi_id", F.sum(F.bit_count("qx") + F.bit_count("qy")).over(Window.partitionBy("row").orderBy("col")).alias("ones")))
query("ntile_moves", "select event_id, ntile(4) over (partition by user_id order by ts, event_id)::int \"quarter\" from events")(lambda s, d: poi.table(s, d, "events").select("event_id", F.ntile(4).over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("quarter")))
query("recent_moves_range", "select event_id, count(*) over (partition by user_id order by floor(epoch(ts))::bigint range between 86400 preceding and current row) recent from events")(lambda s, d: poi.table(s, d, "events").withColumn("e", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("e").rangeBetween(-86400, 0)).alias("recent")))
query("dense_rank_values", "select event_id, dense_rank() over (partition by user_id order by event_type)::int r from events")(lambda s, d: poi.table(s, d, "events").select("event_id", F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).alias("r")))
query("top_cells", f"{_S} select {_C('qx')} cx, {_C('qy')} cy, count(*) c from poi group by 1, 2 order by c desc, cx, cy limit 10")(lambda s, d: _pois(s, d).groupBy(F.expr(f"(qx - 1) * {GRID} div {poi.SIDE}").alias("cx"), F.expr(f"(qy - 1) * {GRID} div {poi.SIDE}").alias("cy")).agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), "cx", "cy").limit(10))
query("topk_per_bucket", f"{_HB}, r as (select col, poi_id, row_number() over (partition by col order by hkey desc, poi_id) i from hb) select col, poi_id from r where i <= 3")(lambda s, d: (lambda m: m.withColumn("i", F.row_number().over(Window.partitionBy("col").orderBy(F.desc("hkey"), "poi_id"))).where("i <= 3").select("col", "poi_id"))(buckets.with_key(_index(s, d).matrix)))
_E1, _E2 = "select user_id from events where event_type = 'click'", "select user_id from events where value > 100"
for _op, _q in (("union", "union"), ("union_all", "union all"), ("intersect", "intersect"), ("intersect_all", "intersect all"), ("except", "except"), ("except_all", "except all")):
    query(f"set_{_op}", f"{_E1} {_q} {_E2}")(lambda s, d, q=_q: (poi.table(s, d, "events").createOrReplaceTempView("set_events"), s.sql(f"{_E1.replace('from events', 'from set_events')} {q} {_E2.replace('from events', 'from set_events')}"))[1])
query("above_mean_leaf", f"{_HB}, c as (select col, max(hkey) - min(hkey) w from hb group by 1) select col, w from c where w > (select avg(w) from c)")(lambda s, d: (lambda c: c.crossJoin(F.broadcast(c.agg(F.avg("w").alias("m")))).where("w > m").select("col", "w"))(buckets.with_key(_index(s, d).matrix).groupBy("col").agg((F.max("hkey") - F.min("hkey")).alias("w"))))


@query("exists_neighbour", f"with {sql.sets('poi_dup')} select poi_id from poi a where exists (select 1 from poi b where b.qx = a.qx and b.qy = a.qy and b.poi_id <> a.poi_id)")
def _(s, d):
    _pois(s, d, "poi_dup").createOrReplaceTempView("dup_poi")
    return s.sql("select poi_id from dup_poi a where exists (select 1 from dup_poi b where b.qx = a.qx and b.qy = a.qy and b.poi_id <> a.poi_id)")


query("moves_per_hour", "select date_trunc('hour', ts) \"hour\", count(*) moves from events group by 1")(lambda s, d: poi.table(s, d, "events").groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(F.count(F.lit(1)).alias("moves")))
query("dist2", f"{_S} select poi_id, (qx - 1000) * (qx - 1000) + (qy - 1000) * (qy - 1000) d2 from poi")(lambda s, d: _pois(s, d).select("poi_id", F.expr("(qx - 1000) * (qx - 1000) + (qy - 1000) * (qy - 1000)").alias("d2")))
query("modmul_toy", "select o_orderkey, ((o_orderkey::hugeint * 123456789012345678) % 576460736790593801)::bigint z from orders")(lambda s, d: poi.table(s, d, "orders").select("o_orderkey", server.modmul(F.col("o_orderkey"), F.lit(123456789012345678), 576460736790593801).cast("long").alias("z")))
query("cell_lists", f"{_S} select {_C('qx')} cx, list(poi_id order by poi_id) pois from poi group by 1")(lambda s, d: _pois(s, d).groupBy(F.expr(f"(qx - 1) * {GRID} div {poi.SIDE}").alias("cx")).agg(F.sort_array(F.collect_list("poi_id")).alias("pois")))
query("embedding_pairs", "select vec_id, list_sum([e::double * e::double for e in embedding])::double > 0.5 long from embeddings")(lambda s, d: poi.table(s, d, "embeddings").select("vec_id", (F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")) > 0.5).alias("long")))
query("metrics_map", "select event_id, 'value' metric, \"value\"::double amount from events where \"value\" > 0 union all select event_id, 'k', (props->>'$.k')::double from events where (props->>'$.k')::double > 0")(lambda s, d: poi.table(s, d, "events").select("event_id", F.explode(F.map_filter(F.create_map(F.lit("value"), F.col("value").cast("double"), F.lit("k"), F.get_json_object("props", "$.k").cast("double")), lambda k, v: v > 0)).alias("metric", "amount")))
query("events_k", "select event_id, (props->>'$.k')::int k from events")(lambda s, d: poi.table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
query("metrics_json", "select event_id, '{\"k\":' || (props->>'$.k') || '}' j from events")(lambda s, d: poi.table(s, d, "events").select("event_id", F.to_json(F.from_json("props", "k int")).alias("j")))
query("cell_inline", f"{_S} select poi_id, qx from poi")(lambda s, d: _pois(s, d).groupBy((F.col("poi_id") % 64).alias("g")).agg(F.collect_list(F.struct("poi_id", "qx")).alias("l")).select(F.inline("l")))
query("empty_cells", f"{_S}, c as (select {_C('qx')} cx, {_C('qy')} cy, count(*) c from poi group by 1, 2), a as (select x, y from (select unnest(range({GRID})) x), (select unnest(range({GRID})) y)) select x::int cx, y::int cy from a left join c on x = cx and y = cy where coalesce(c, 0) = 0")(lambda s, d: s.range(GRID * GRID).select((F.col("id") % GRID).cast("int").alias("cx"), F.expr(f"cast(id div {GRID} as int)").alias("cy")).join(_pois(s, d).select(F.expr(f"cast((qx - 1) * {GRID} div {poi.SIDE} as int)").alias("cx"), F.expr(f"cast((qy - 1) * {GRID} div {poi.SIDE} as int)").alias("cy")), ["cx", "cy"], "left_anti"))
query("safe_casts", "select event_id, try_cast(event_type as int) bad, coalesce(try_cast(props->>'$.k' as int), -1)::int good from events")(lambda s, d: poi.table(s, d, "events").select("event_id", F.col("event_type").try_cast("int").alias("bad"), F.coalesce(F.get_json_object("props", "$.k").try_cast("int"), F.lit(-1)).alias("good")))
query("hash_sample", f"{_S} select poi_id from poi where (poi_id * 2654435761) % 1000 < 50")(lambda s, d: _pois(s, d).where("(poi_id * 2654435761) % 1000 < 50").select("poi_id"))


@query("sql_nn_hilbert", f"{_S} select poi_id, {sql.hilbert('qx', 'qy')} hkey, (qx - 1) * 16 // {sql.SIDE} cx from poi")
def _(s, d):
    sqlfunctions.register(s)
    _pois(s, d).createOrReplaceTempView("sql_poi")
    return s.sql("select poi_id, hilbert_key(qx, qy) hkey, grid_cell(qx, 16) cx from sql_poi")


@query("udtf_decode", f"{_S} select poi_id, 0 slot, qx, qy from poi")
def _(s, d):
    sqlfunctions.register(s)
    _pois(s, d).select("poi_id", codec.encode(F.col("qx"), F.col("qy")).alias("obj")).createOrReplaceTempView("decode_poi")
    return s.sql("select poi_id, c.slot, c.qx, c.qy from decode_poi, lateral decode_cell(obj) c")


@query("udtf_probe", """with recursive w as (select distinct o_custkey % 15 wanted from orders), p as (select wanted, 0 step, 0 lo, 14 hi from w
 union all select wanted, step + 1, case when (lo + hi) // 2 < wanted then (lo + hi) // 2 + 1 else lo end, case when (lo + hi) // 2 < wanted then hi else (lo + hi) // 2 - 1 end from p where (lo + hi) // 2 <> wanted)
 select wanted::int wanted, step::int step, ((lo + hi) // 2)::int place from p""")
def _(s, d):
    sqlfunctions.register(s)
    poi.table(s, d, "orders").selectExpr("cast(o_custkey % 15 as int) wanted").distinct().createOrReplaceTempView("probe_wanted")
    return s.sql("select w.wanted, p.step, p.place from probe_wanted w, lateral probe_trace(15, w.wanted) p")


# --- streams -----------------------------------------------------------------------------------------------


@query("stream_nn", f"with {sql.MOVES}, {sql.sets(SKEW)}, {sql.HB}, mk as materialized (select event_id, user_id, {sql.hilbert('qx', 'qy')} h from mv) select event_id, user_id, coalesce(min(bucket) filter (where hi_key >= h), max(bucket)) col from mk, root group by event_id, user_id")
def _(s, d):
    return live.run(live.answers(live.move_stream(s, d), _index(s, d)))


query("stream_tumbling", "select epoch(date_trunc('hour', ts))::bigint \"start\", count(*) moves from events group by 1")(lambda s, d: live.run(live.tumbling(live.move_stream(s, d)), "complete").select(F.unix_timestamp("start").alias("start"), "moves"))
query("stream_sliding", "select epoch(date_trunc('hour', ts) - to_hours(k))::bigint \"start\", count(*) moves from events, (select unnest([0, 1])::int k) group by 1")(lambda s, d: live.run(live.sliding(live.move_stream(s, d)), "complete").select(F.unix_timestamp("start").alias("start"), "moves"))
query("stream_session", "with g as (select user_id, ts, case when ts - lag(ts) over w < interval 6 hours then 0 else 1 end n from events window w as (partition by user_id order by ts)), s as (select user_id, ts, sum(n) over (partition by user_id order by ts) k from g) select user_id, floor(epoch(min(ts)))::bigint \"start\", count(*) moves from s group by user_id, k")(lambda s, d: live.run(live.sessions(live.move_stream(s, d)), "complete").select("user_id", F.unix_timestamp("start").alias("start"), "moves"))
query("stream_dedup", "select event_id from events")(lambda s, d: live.run(live.deduplicated(live.move_stream(s, d).unionByName(live.move_stream(s, d)))).select("event_id"))
query("stream_sink", "select count(*) moves from events")(lambda s, d: live.run(live.move_stream(s, d)).agg(F.count(F.lit(1)).alias("moves")))
query("stream_colocated", _CO)(lambda s, d: live.run(live.colocated(live.move_stream(s, d))))


@query("stream_late", "with w as (select date_trunc('hour', ts) h, count(*) moves from events group by 1) select epoch(h)::bigint \"start\", moves from w where h + interval 1 hour <= (select max(ts) - interval 10 minutes from events)")
def _(s, d):
    """Rows of the first hour come again after the watermark has passed them: they are dropped, closed windows stand."""
    import time

    path, events = live.folder(s, "late"), poi.table(s, d, "events")
    ends = events.agg(F.min(F.date_trunc("hour", "ts")).alias("t0"), F.max("ts").alias("t1"))
    marked = events.crossJoin(F.broadcast(ends))
    # a watermark holds for the rows of the batch after the next
    for part, rows in enumerate((marked.where("ts < t1"), marked.where("ts = t1"), marked.where("date_trunc('hour', ts) = t0"))):
        rows.drop("t0", "t1").coalesce(1).write.parquet(f"{path}/part={part}")
        time.sleep(1.1)  # files are taken by age
    stream = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)
    counted = live.tumbling(live.move_stream(s, d, stream).withWatermark("ts", "10 minutes"))
    return live.run(counted).select(F.unix_timestamp("start").alias("start"), "moves")


@query("stream_attack", _SURV)
def _(s, d):
    """The running suspect set of every mover equals the batch count."""
    runs = _runs(s, d)
    members = runs.groupBy("tick", "run").agg(F.collect_list("user_id").alias("members"))
    path = live.folder(s, "runs")
    runs.join(members, ["tick", "run"]).select("user_id", "tick", "members").write.parquet(path)
    stream = s.readStream.schema("user_id long, tick int, members array<long>").parquet(path)
    s.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    return live.run(live.running_suspects(stream))
