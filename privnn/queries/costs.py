"""Queries: oblivious fetch, cost reducers, cloaking baseline, attacks and measures."""

from __future__ import annotations

import math
import uuid

import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from ..functions import codec, residues
from ..functions.residues import TOY
from ..operators import approx, attack, buckets, client, cloaking, compress, fetch, index, matrix, measures, mining, parallel, server, shape
from ..operators.ranking import reliable
from ..plans import build as plans
from ..sources import poi
from . import sql
from .nearest import _SERIES, SKEW, _asks, _index, _pois, _series
from .registry import query

N = TOY.n
WANTED, SEED = 3, 11
_Y = residues.request(TOY, 400, WANTED, SEED)
_YSQL = f"yy as (select (i - 1)::int col, y from (select unnest(range(1, 401)) i, unnest([{', '.join(map(str, _Y))}]) y))"
_HB = f"with {sql.sets(SKEW)}, {sql.HB}"
_PLANES = "pl as (select \"row\", col, b::int bit, (((qx * 4294967296 + qy) >> (63 - b)) & 1) v from hb, (select unnest(range(64)) b))"
_ONES = f"{_HB}, {_PLANES}, {_YSQL}, tx as materialized (select \"row\", bit, list(col order by col) cols from pl where v = 1 group by 1, 2), z as (select \"row\", bit, list_reduce(list(y::hugeint), lambda a, b: (a * b) % {N}, 1::hugeint)::bigint z from pl join yy using (col) where v = 1 group by 1, 2)"


def _toy(cols):
    """Numbers for ``cols`` columns: those of the SQL, and ones, which change no product, for columns that it does not name."""
    return _Y[:cols] + [1] * (cols - len(_Y))


_X = lambda j: f"({j} * {j} * 402653189 * 805306457 + {j} * 201326611 + 100663319) % {N}"
_YWHOLE = f"{_YSQL}, yw as (select * from yy union all select j::int, ({_X('j::hugeint')}) * ({_X('j::hugeint')}) % {N} from (select unnest(range(400, t)) j from sz))"


def _toy_whole(cols):
    """Numbers for ``cols`` columns: those of the SQL, then a square of each further column's own."""
    roots = ((j * j * 402653189 * 805306457 + j * 201326611 + 100663319) % N for j in range(len(_Y), cols))
    return _Y[:cols] + [x * x % N for x in roots]


def _toy_request(s, cols):
    return s.createDataFrame([(j, str(y)) for j, y in enumerate(_Y[:cols])], "col int, y string").select("col", F.col("y").cast("decimal(38,0)").alias("y"))


def _planes(ix):
    return ix.objects().select("row", "col", F.posexplode(codec.bit_list(F.col("obj"))).alias("bit", "v"))


def _toy_z(replies):
    """Replies under the toy modulus as longs; rows without a 1 bit reply 1 and are left to the reader."""
    return replies.select("row", "bit", F.conv(F.hex("z"), 16, 10).cast("long").alias("z")).where("z <> 1")


_SMALL = (1019, 1021)


@query("residue_test", f"with sq as (select unnest(range(1, 1021)) x), a as (select distinct x * x % {_SMALL[0]} r from sq where x % {_SMALL[0]} > 0), b as (select distinct x * x % {_SMALL[1]} r from sq) select o_orderkey z, (o_orderkey % {_SMALL[0]} in (select r from a) and o_orderkey % {_SMALL[1]} in (select r from b))::int square from orders")
def _(s, d):
    keys = residues.Keys(*_SMALL)

    @arrow_udf("int")
    def square(z: pa.Array) -> pa.Array:
        return pa.array([int(residues.is_square(x, keys)) for x in z.to_pylist()], pa.int32())

    return poi.table(s, d, "orders").select(F.col("o_orderkey").alias("z"), square("o_orderkey").alias("square"))


@query("jacobi_all_plus", f"{_HB} select t cols, t plus, 1::bigint non_squares from sz")
def _(s, d):
    t = buckets.side_of(_pois(s, d).count())
    keys = residues.make_keys(256, 5)
    n = keys.n

    @arrow_udf("int")
    def sign(y: pa.Array) -> pa.Array:
        return pa.array([residues.jacobi(int.from_bytes(x, "big"), n) for x in y.to_pylist()], pa.int32())

    req = client.request_frame(s, keys, t, WANTED)
    odd = sum(1 for r in req.select("y").collect() if not residues.is_square(int.from_bytes(r[0], "big"), keys))
    return req.agg(F.count(F.lit(1)).alias("cols"), F.sum((sign("y") == 1).cast("long")).alias("plus")).withColumn("non_squares", F.lit(odd).cast("long"))


@query("request_shape", f"{_HB} select t cols, 32::bigint bytes_each, t * 256 bits from sz")
def _(s, d):
    t = buckets.side_of(_pois(s, d).count())
    req = client.request_frame(s, residues.make_keys(256, 5), t, 1)
    return req.agg(F.count(F.lit(1)).alias("cols"), F.max(F.length("y")).cast("long").alias("bytes_each")).withColumn("bits", F.col("cols") * 8 * F.col("bytes_each"))


_B16 = "b as (select row_number() over (order by o_orderkey) idx, (o_orderkey * 7 // 3) % 2 bit from (select o_orderkey from orders order by 1 limit 16))"


@query("bits_16", f"with {_B16} select idx::int idx, bit::int bit from b")
def _(s, d):
    return poi.bits_16(s, d)


@query("matrix_layout", f'with {_B16} select idx::int idx, ((idx - 1) % 4 + 1)::int "row", ((idx - 1) // 4 + 1)::int col from b')
def _(s, d):
    return matrix.layout(poi.bits_16(s, d), 16).select("idx", "row", "col")


@query("fetch_bit_10", f"with {_B16} select 10 idx, bit::int bit from b where idx = 10")
def _(s, d):
    cells = matrix.layout(poi.bits_16(s, d), 16).select((F.col("row") - 1).alias("row"), (F.col("col") - 1).alias("col"), F.unhex(F.lpad(F.hex(F.col("bit").cast("long")), 2, "0")).alias("obj"))
    keys = residues.make_keys(256, 9)
    got = fetch.fetch_object(cells, keys, 1, 2, 4, 8)
    return got.select(F.lit(10).alias("idx"), F.conv(F.hex("obj"), 16, 10).cast("int").alias("bit"))


@query("product_ones", f'{_ONES} select "row", bit, z from z')
def _(s, d):
    ix = _index(s, d)
    return server.product_toy(_planes(ix).where("v = 1"), _toy_request(s, ix.t), N)


@query("product_squares", f'{_HB}, {_PLANES}, {_YSQL} select "row", bit, list_reduce(list((case when v = 1 then y else (y::hugeint * y) % {N} end)::hugeint), lambda a, b: (a * b) % {N}, 1::hugeint)::bigint z from pl join yy using (col) group by 1, 2')
def _(s, d):
    ix = _index(s, d)
    return server.product_toy(_planes(ix), _toy_request(s, ix.t), N, "squares")


for _v in ("ones", "blocks", "cached"):
    query(f"product_{_v}_arrow" if _v == "ones" else f"product_{_v}", f'{_ONES} select "row", bit, z from z')(lambda s, d, v=_v: (lambda ix: _toy_z(server.product(ix.objects(), {0: _toy(ix.t)}, N, variant=v)))(_index(s, d)))


@query("product_tiled", f'{_ONES} select "row", bit, z from z')
def _(s, d):
    ix = _index(s, d)
    req = s.createDataFrame([(0, j, y.to_bytes(8, "big")) for j, y in enumerate(_toy(ix.t))], "query_id long, col int, y binary")
    return _toy_z(server.product_tiled(ix.objects(), req, N, 32))


@query("product_batch", f'{_ONES} select q::bigint query_id, "row", bit, z from z, (select unnest([0, 1]) q)')
def _(s, d):
    ix = _index(s, d)
    both = server.product(ix.objects(), {0: _toy(ix.t), 1: _toy(ix.t)}, N)
    return both.select("query_id", "row", "bit", F.conv(F.hex("z"), 16, 10).cast("long").alias("z")).where("z <> 1")


@query("product_udaf", f'{_ONES} select "row", bit, z from z')
def _(s, d):
    """The product as a grouped aggregate of its own."""
    modprod_ = _grouped_product()
    ix = _index(s, d)
    return _planes(ix).where("v = 1").join(F.broadcast(_toy_request(s, ix.t).withColumn("y", F.col("y").cast("long"))), "col").groupBy("row", "bit").agg(modprod_("y").alias("z"))


def _grouped_product():
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    def modprod(y: pd.Series) -> int:
        z = 1
        for x in y:
            z = z * int(x) % N
        return z

    modprod.__annotations__ = {"y": pd.Series, "return": int}
    return pandas_udf(modprod, "long")


@query("fetch_column", f'{_HB} select "row", qx, qy from hb where col = {WANTED}')
def _(s, d):
    ix = _index(s, d)
    return fetch.fetch_column(ix.objects(), residues.make_keys(256, 21), WANTED, ix.t).select("row", codec.decode_x(F.col("obj")).alias("qx"), codec.decode_y(F.col("obj")).alias("qy")).where("qx <> 0")


@query("fetch_object", f'{_HB} select "row", qx, qy from hb where col = {WANTED} and "row" = 5')
def _(s, d):
    ix = _index(s, d)
    return fetch.fetch_object(ix.objects(), residues.make_keys(256, 22), 5, WANTED, ix.t).select("row", codec.decode_x(F.col("obj")).alias("qx"), codec.decode_y(F.col("obj")).alias("qy"))


@query("fetch_clear", f'{_HB}, {sql.CHOSEN} select query_id, col, "row", poi_id from hb join qc using (col)')
def _(s, d):
    ix = _index(s, d)
    return fetch.fetch_clear(ix.matrix, approx.choose_column(ix, _asks(s, d)).select("query_id", "col")).select("query_id", "col", "row", "poi_id")


_PIECES = """px as (select doc_id, hex(encode(coalesce(text, ''))) h from documents), pc as (select doc_id, h, unnest(range(greatest(length(h) // 2 - 1, 0) // 128 + 1)) piece from px),
 po as materialized (select doc_id, piece::int piece, substr(h, piece * 256 + 1, 256) p from pc), ob as materialized (select doc_id, piece, lpad(printf('%X', length(p) // 2), 4, '0') || rpad(p, 256, '0') obj from po)"""


@query("payload_docs", f"with {_PIECES} select doc_id, piece, md5(obj) digest from ob")
def _(s, d):
    """Whole texts as objects of one size; digests of their hexadecimal form."""
    return poi.payload_docs(s, d).select("doc_id", "piece", F.md5(F.hex("obj").cast("binary")).alias("digest"))


@query("fetch_document", f"with {_PIECES}, rk as (select *, row_number() over (order by doc_id, piece) - 1 rank, count(*) over () n from ob), sd as (select *, (floor(sqrt(n - 1)) + 1)::bigint r from rk) select doc_id, piece, obj from sd where rank = r + 2")
def _(s, d):
    """One piece of a document by oblivious fetch, as fetched."""
    docs = reliable(poi.payload_docs(s, d).withColumn("key", F.col("doc_id") * (1 << 20) + F.col("piece")))
    n = docs.count()
    m = matrix.from_objects(docs, "key", n)
    r, c = matrix.shape_of(n)
    got = fetch.fetch_object(m.select("row", "col", "obj"), residues.make_keys(128, 4), 2, 1, c, 130 * 8)
    return got.crossJoin(m.where("row = 2 and col = 1").select("key")).select(F.expr("key div (1 << 20)").alias("doc_id"), F.expr("cast(key % (1 << 20) as int)").alias("piece"), F.hex("obj").alias("obj"))


@query("fetch_recursive", f"with {_B16} select idx::int idx, bit::int bit from b where idx in (3, 10)")
def _(s, d):
    cells = matrix.layout(poi.bits_16(s, d), 16).select((F.col("row") - 1).alias("row"), (F.col("col") - 1).alias("col"), F.col("bit").alias("v"))
    keys = residues.make_keys(128, 3)
    return s.createDataFrame([(i, fetch.fetch_recursive(cells, keys, (i - 1) % 4, (i - 1) // 4, 4, 4)[0]) for i in (3, 10)], "idx int, bit int")


# --- cost reducers ------------------------------------------------------------------------------------


@query("reply_distinct", f"{_ONES.replace(_YSQL, _YWHOLE).replace('pl join yy', 'pl join yw')} select (t * 64)::bigint replies, (select count(distinct z) from z) + (case when (select count(*) from z) < t * 64 then 1 else 0 end) \"distinct\" from sz")
def _(s, d):
    ix = _index(s, d)
    return compress.distinct_bound(server.product(ix.objects(), {0: _toy_whole(ix.t)}, N)).drop("query_id")


@query("reply_deflate")
def _(s, d):
    ix = _index(s, d)
    return compress.deflate(server.product(ix.objects(), {0: residues.request(residues.make_keys(256, 5), ix.t, 1, 3)}, residues.make_keys(256, 5).n))


_N = "nm as (select count(*) n from orders group by year(o_orderdate))"
_NM = f"{_N}, mm as (select unnest([1, 64, 640, 4288]) m)"


def _sizes(s, d):
    """(n): the orders of each year, as sizes of sets."""
    return poi.table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y")).agg(F.count(F.lit(1)).alias("n")).select("n")


def _numbers(s, d):
    return [r["n"] for r in _sizes(s, d).collect()]


@query("shape_best", f"with {_NM} select n::bigint n, m::bigint m, greatest(1, ceil(sqrt(n / m)))::bigint r, ceil(n / greatest(1, ceil(sqrt(n / m))))::bigint s from nm, mm")
def _(s, d):
    rows = [(n, m, *shape.best(n, m)) for n in _numbers(s, d) for m in (1, 64, 640, 4288)]
    return s.createDataFrame(rows, "n long, m long, r long, s long")


@query("shape_argmin", f"with {_N}, mm as (select unnest([1, 64, 640]) m), r as (select n, m, unnest(range(1, n + 1)) r from nm, mm), c as (select n, m, r, ceil(n / r)::bigint + m * r c from r) select n::bigint n, m::bigint m, min(c)::bigint least from c group by 1, 2")
def _(s, d):
    rows = [(n, m, int(shape.cost(c, r, m, 1))) for n in sorted(set(_numbers(s, d))) for m in (1, 64, 640) for r, c in [shape.best(n, m, "argmin")]]
    return s.createDataFrame(rows, "n long, m long, least long")


@query("shape_disclosure", f"with {_NM} select n::bigint n, m::bigint m, (n * (m // 64 + 1))::bigint tall, greatest(1, ceil(sqrt(n / m)))::bigint * (m // 64 + 1) best, (m // 64 + 1)::bigint flat from nm, mm")
def _(s, d):
    rows = _sizes(s, d).select("n", F.explode(F.array(*[F.lit(m).cast("long") for m in (1, 64, 640, 4288)])).alias("m"))
    p = F.expr("m div 64 + 1")
    return rows.select("n", "m", shape.disclosure(F.col("n"), p).alias("tall"), shape.disclosure(shape.best_rows(F.col("n"), F.col("m")), p).alias("best"), shape.disclosure(F.lit(1).cast("long"), p).alias("flat"))


@query("shape_compare", f"{_SERIES} select g::int g, (768::bigint * g + 768::bigint * 64 * pmax * g) square_bits, (768 * ceil(g * g / greatest(1, ceil(sqrt(g * g / (64 * pmax)))))::bigint + 768::bigint * 64 * pmax * greatest(1, ceil(sqrt(g * g / (64 * pmax))))::bigint) rect_bits from f")
def _(s, d):
    rows = [(g, shape.cost(g, g, 64 * p, 768), shape.cost(shape.best(g * g, 64 * p)[1], shape.best(g * g, 64 * p)[0], 64 * p, 768)) for g, p in ((r["g"], r["pmax"]) for r in _series(s, d).collect())]
    return s.createDataFrame(rows, "g int, square_bits long, rect_bits long")


@query("root_reveal", f"with {_NM} select n::bigint n, ceil(sqrt(n))::bigint entries from nm")
def _(s, d):
    return _sizes(s, d).select("n", shape.root_reveal(F.col("n")).alias("entries"))


@query("transactions", f'{_HB}, {_PLANES} select "row", bit, list(col order by col) cols from pl where v = 1 group by 1, 2')
def _(s, d):
    return mining.transactions(_index(s, d).objects())


W = 8
_SUP = f"sup as (select ceil(0.05 * t * 64)::bigint least from sz), it as (select \"row\", bit, col, col // {W} block from pl where v = 1)"
_ITEM1 = f"{_HB}, {_PLANES}, {_SUP}"
_IT2 = 'from it a join it b on a."row" = b."row" and a.bit = b.bit and a.block = b.block and a.col < b.col'


def _mined(s, d, **options):
    ix = _index(s, d)
    tx = mining.transactions(ix.objects())
    return ix, tx, mining.apriori(tx, 0.05, ix.t * 64, block_cols=W, **options)


query("itemsets_1", f"{_ITEM1} select [col] cols, count(*) support from it group by col having count(*) >= (select least from sup)")(lambda s, d: _mined(s, d, max_len=1)[2].select("cols", "support"))
query("itemsets_2", f"{_ITEM1} select [a.col, b.col] cols, count(*) support {_IT2} group by a.col, b.col having count(*) >= (select least from sup)")(lambda s, d: _mined(s, d, min_len=2, max_len=2)[2].select("cols", "support"))
query("itemsets_3", f'{_ITEM1} select [a.col, b.col, c.col] cols, count(*) support {_IT2} join it c on a."row" = c."row" and a.bit = c.bit and a.block = c.block and b.col < c.col group by a.col, b.col, c.col having count(*) >= (select least from sup)')(lambda s, d: _mined(s, d, min_len=3, max_len=3)[2].select("cols", "support"))


@query("itemsets_parity", "select 0::bigint differ")
def _(s, d):
    ix, tx, found = _mined(s, d)
    other = mining.fpgrowth(tx, 0.05, ix.t * 64, W)
    mine = found.select("cols", "support")
    return mine.exceptAll(other).unionByName(other.exceptAll(mine)).agg(F.count(F.lit(1)).alias("differ"))


@query("itemset_order", f"{_ITEM1}, s2 as (select a.block, [a.col, b.col] cols, count(*) support {_IT2} group by a.block, a.col, b.col having count(*) >= (select least from sup)) select block::int block, (row_number() over (partition by block order by support desc, cols))::int itemset_id, cols from s2")
def _(s, d):
    return plans.order_itemsets(_mined(s, d, min_len=2, max_len=2)[2]).select("block", "itemset_id", "cols")


@query("plan_rows", f"{_HB}, {_PLANES} select \"row\", bit, count(*) covered from pl where v = 1 group by 1, 2")
def _(s, d):
    """Parts of a plan are disjoint and cover the row: their columns add up to the row's own."""
    ix, tx, sets = _mined(s, d, min_len=2)
    plan = plans.build(tx, sets, W)
    bits = F.aggregate("parts", F.bit_count("rest").cast("long"), lambda a, p: a + F.bit_count(p))
    union = F.aggregate("parts", F.col("rest"), lambda a, p: a.bitwiseOR(p))
    return plan.where(union == F.col("mask")).groupBy("row", "bit").agg(F.sum(bits).alias("covered"))


@query(
    "plan_savings",
    f"""with recursive {_HB[5:]}, {_PLANES}, {_SUP}, mk as materialized (select "row", bit, block, sum(1 << (col % {W}))::bigint mask from it group by 1, 2, 3),
 um as materialized (select block, mask, count(*) n from mk group by 1, 2),
 cand as materialized (select block, s, sum(n) support from um, (select unnest(range(3, {1 << W})) s) where bit_count(s) >= 2 and mask & s = s group by 1, 2 having sum(n) >= (select least from sup)),
 st as materialized (select block, s, row_number() over (partition by block order by bit_count(s) desc, support desc, list_filter(range({W}), lambda i: s >> i & 1 = 1)) i from cand),
 walk as (select block, mask, mask rest, 0::bigint i, 0::bigint part from um
   union all select w.block, w.mask, w.rest - (case when w.rest & st.s = st.s then st.s else 0 end), st.i, case when w.rest & st.s = st.s then st.s else 0 end from walk w join st on st.block = w.block and st.i = w.i + 1),
 fin as (select block, mask, min(rest) rest, count(*) filter (where part > 0) parts from walk group by 1, 2),
 tab as (select sum(bit_count(part) - 1) c from (select distinct block, part from walk where part > 0))
 select sum(n * bit_count(mask))::bigint naive, (sum(n * (parts + bit_count(rest))) + (select coalesce(c, 0) from tab))::bigint planned from um join fin using (block, mask)""",
)
def _(s, d):
    ix, tx, sets = _mined(s, d, min_len=2)
    return plans.multiplications(plans.build(tx, sets, W)).select("naive", "planned")


@query("product_planned", f'{_ONES} select "row", bit, z from z')
def _(s, d):
    ix, tx, sets = _mined(s, d, min_len=2)
    return _toy_z(plans.product_planned(ix.objects(), {0: _toy(ix.t)}, N, plans.as_dictionary(sets), W))


_ROWW = f'{_HB}, {_PLANES}, rw as (select "row", sum(v)::bigint ones from pl group by 1)'


@query("partition_balance", f'{_ROWW}, p as (select "row", ones, ((row_number() over (order by "row") - 1) * 8 // (select count(*) from rw))::int part from rw) select part, sum(ones)::bigint ones from p group by 1')
def _(s, d):
    return parallel.partition_rows(_index(s, d).objects(), 8).groupBy("part").agg(F.sum("ones").alias("ones"))


@query("partition_balance_ones", f'{_ROWW}, p as (select "row", ones, least(7, (coalesce(sum(ones) over (order by "row" rows between unbounded preceding and 1 preceding), 0) * 8 // (select sum(ones) from rw)))::int part from rw) select part, sum(ones)::bigint ones from p group by 1')
def _(s, d):
    return parallel.partition_rows(_index(s, d).objects(), 8, "ones").groupBy("part").agg(F.sum("ones").alias("ones"))


def scratch(s, name: str) -> str:
    """A folder that all executors share: under the checkpoint folder of the session, else of the warehouse."""
    base = s.conf.get("spark.checkpoint.dir", None) or s.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


@query("index_versions", f"{_HB} select v::int \"version\", 'hilbert' kind, n, t from sz, (select unnest([1, 2]) v)")
def _(s, d):
    ix, path = _index(s, d), scratch(s, "index")
    for v in (1, 2):
        index.publish(ix, path, v)
    assert index.load(s, path, 2).matrix.count() == ix.n
    return index.versions(s, path)


# --- cloaking and attacks --------------------------------------------------------------------------------

K = 20
_US = f"{sql.users('users_skew', 1000)}"
_RUNS = f"uk as materialized (select user_id, qx, qy, {sql.hilbert('qx', 'qy')} hkey from us), ur2 as (select *, row_number() over (order by hkey, user_id) - 1 rank, count(*) over () n from uk), rn as materialized (select user_id, qx, qy, least(rank // {K}, greatest(n // {K} - 1, 0))::int run from ur2)"


def _users(s, d):
    return poi.users(s, d, "users_skew", 1000)


for _n in ("users_uniform", "users_skew"):
    query(_n, f"with {sql.users(_n, 1000)} select user_id, qx, qy from us")(lambda s, d, n=_n: poi.users(s, d, n, 1000))


@query("cloak_regions", f"with {_US}, {_RUNS} select run, min(qx) xlo, min(qy) ylo, max(qx) xhi, max(qy) yhi, list(user_id order by user_id) members from rn group by 1")
def _(s, d):
    return cloaking.regions(_users(s, d), K)


@query("cloak_answer", f"with {sql.sets(SKEW)}, {_US}, best as (select u.user_id, min({sql.D2}) d2 from us u, poi p group by 1) select user_id, d2 from best")
def _(s, d):
    """What the anonymizer hands each user is the true nearest."""
    runs = cloaking.runs(_users(s, d), K)
    found = cloaking.candidates(cloaking.regions(_users(s, d), K), _pois(s, d))
    return cloaking.answer(found, runs).select("user_id", "d2")


@query("cloak_candidates", f"with {sql.sets(SKEW)}, {_US}, {_RUNS}, bx as (select run, min(qx) xlo, min(qy) ylo, max(qx) xhi, max(qy) yhi from rn group by 1), pb as materialized (select run, i * 3 + j probe, xlo + (xhi - xlo) * i // 2 px, ylo + (yhi - ylo) * j // 2 py from bx, (select unnest([0, 1, 2]) i), (select unnest([0, 1, 2]) j)) select run, probe, min((qx - px) * (qx - px) + (qy - py) * (qy - py)) d2 from pb, poi group by 1, 2")
def _(s, d):
    """At nine places of each region the nearest candidate is the nearest of all POIs."""
    boxes = cloaking.regions(_users(s, d), K)
    two = lambda name: F.explode(F.array(*map(F.lit, range(3)))).alias(name)
    probes = boxes.select("run", "xlo", "ylo", "xhi", "yhi", two("i")).select("*", two("j")).select("run", (F.col("i") * 3 + F.col("j")).alias("probe"), F.expr("xlo + (xhi - xlo) * i div 2").alias("px"), F.expr("ylo + (yhi - ylo) * j div 2").alias("py"))
    near = probes.join(cloaking.candidates(boxes, _pois(s, d)), "run")
    return near.groupBy("run", "probe").agg(F.min((F.col("qx") - F.col("px")) * (F.col("qx") - F.col("px")) + (F.col("qy") - F.col("py")) * (F.col("qy") - F.col("py"))).alias("d2"))


TICKS = 6
_TK = f"""t0 as (select date_trunc('hour', min(ts)) t0 from mv), pl as materialized (select u.tick, m.user_id, arg_max(m.qx, (epoch_us(m.ts)::hugeint * 100000000 + m.event_id)) qx, arg_max(m.qy, (epoch_us(m.ts)::hugeint * 100000000 + m.event_id)) qy
  from mv m, t0, (select unnest(range({TICKS})) tick) u where m.ts < t0 + to_hours(u.tick::int + 1) group by 1, 2),
 pk as materialized (select *, {sql.hilbert('qx', 'qy')} hkey from pl),
 pr as (select *, row_number() over (partition by tick order by hkey, user_id) - 1 rank, count(*) over (partition by tick) n from pk),
 rt as materialized (select tick, user_id, least(rank // {K}, greatest(n // {K} - 1, 0)) run from pr)"""
_SURV = f"""with {sql.MOVES}, {_TK}, shared as (select a.user_id u, t.tick t, b.user_id v, count(*) c from rt a join rt b on a.tick = b.tick and a.run = b.run join rt t on t.user_id = a.user_id and a.tick <= t.tick group by 1, 2, 3)
 select u user_id, t::int tick, count(*)::int suspects from shared join (select user_id, min(tick) f from rt group by 1) m on m.user_id = u where c = t - f + 1 group by 1, 2"""


def _runs(s, d, moves=None):
    return attack.runs_at_ticks(attack.places_at_ticks(moves or poi.moves(s, d), TICKS), K)


@query("attack_survivors", _SURV)
def _(s, d):
    return attack.intersect(_runs(s, d)).select("user_id", "tick", "suspects")


@query("asof_last_location", f"with {sql.MOVES}, {_TK} select tick::int tick, user_id, qx, qy from pl")
def _(s, d):
    return attack.places_at_ticks(poi.moves(s, d), TICKS)


@query("identification", f"with {_US}, {_RUNS}, n as (select count(*) n from us), c as (select run, count(*) c from rn group by 1) select 'cloak' \"method\", c::int k, round(1.0::double / c, 12) probability, sum(c)::bigint users from c group by 1, 2, 3 union all select 'fetch', n::int, round(1.0::double / n, 12), n from n")
def _(s, d):
    """The chance to name an asker, by how many users share what the attacker sees."""
    users = _users(s, d)
    n = users.count()
    sizes = cloaking.regions(users, K).select(F.size("members").alias("k")).groupBy("k").agg(F.sum("k").alias("users"))
    ks = [r["k"] for r in sizes.select("k").collect()]  # two sizes: K, and that of the last region
    chance = attack.identification(s, ks, n)
    cloak = chance.where("method = 'cloak'").join(sizes, "k")
    fetch_ = chance.where("method = 'fetch'").limit(1).withColumn("k", F.lit(n)).withColumn("users", F.lit(n).cast("long"))
    return cloak.unionByName(fetch_).withColumn("probability", F.round("probability", 12))


@query("directory_join", f"with {sql.users('users_uniform', 1000)} select a.user_id ask_id, b.user_id from us a join us b using (qx, qy)")
def _(s, d):
    u = poi.users(s, d, "users_uniform", 1000)
    return attack.directory_join(u.withColumnRenamed("user_id", "ask_id"), u)


@query("whole_transfer", f"with {sql.sets(SKEW)} select 'poi_skew' poi_set, count(*) n, 64::bigint m, count(*) * 64 bits from poi")
def _(s, d):
    return measures.whole_transfer(s, [(SKEW, _pois(s, d).count(), 64)])


@query("comm_breakdown", f"{_HB}, k as (select unnest([256, 512, 768, 1024, 1280]) k) select 'hb' \"method\", k::int k, t r, t s, 64::bigint m, k * t request_bits, t * 64 root_bits, k * 64 * t reply_bits, k * t + t * 64 + k * 64 * t total_bits from sz, k")
def _(s, d):
    t = buckets.side_of(_pois(s, d).count())
    return measures.comm(s, [("hb", k, t, t, 64) for k in (256, 512, 768, 1024, 1280)])


_EIGHTHS = [1, 2, 4, 8]


@query(
    "growth_slopes",
    f"""with {sql.sets(SKEW)}, pr as materialized (select qx, qy, row_number() over (order by poi_id) i from poi),
 pn as (select f, count(*) n2, sum(bit_count(qx) + bit_count(qy)) ones from pr, (select unnest({_EIGHTHS}) f) where i <= (select count(*) from poi) * f // 8 group by 1),
 c as (select n2, ones, (floor(sqrt(n2 - 1)) + 1) t from pn), k as (select unnest([256, 512, 768, 1024, 1280]) k)
 select 'products_n' series, round(regr_slope(ln(ones), ln(n2)), 6) slope from c union all select 'comm_n', round(regr_slope(ln(768 * t * 65), ln(n2)), 6) from c
 union all select 'comm_k', round(regr_slope(ln(k * t * 65), ln(k)), 6) from k, (select max(t) t from c)""",
)
def _(s, d):
    """Powers with which counted products and sent bits of built indexes grow."""
    rows, t, total = [], 1, _pois(s, d).count()
    for f in _EIGHTHS:
        ix = buckets.build_hilbert(poi.poi_set(s, d, SKEW, total * f // 8))
        t = ix.t
        rows += [("products_n", float(ix.n), float(ix.objects().agg(F.sum(matrix.ones("obj"))).first()[0])), ("comm_n", float(ix.n), float(shape.cost(t, t, 64, 768)))]
    rows += [("comm_k", float(k), float(shape.cost(t, t, 64, k))) for k in (256, 512, 768, 1024, 1280)]
    df = s.createDataFrame(rows, "series string, x double, y double")
    return measures.fit_power(df, "x", "y", ["series"]).select("series", F.round("slope", 6).alias("slope"))
