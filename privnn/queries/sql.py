"""DuckDB text for the sets and formulas of the checks, written independently of the Spark code."""

from __future__ import annotations

SIDE = 2147483647

_RAW = {
    "poi_uniform": """
 e0 as (select min(o_orderkey) lo, max(o_orderkey) - min(o_orderkey) + 1 total from orders),
 raw as (select o_orderkey id, round(o_totalprice * 100)::bigint x, (o_orderdate::date - date '1970-01-01')::bigint y,
   o_orderkey - lo >= total * 14 // 15 is_query from orders, e0
   where o_orderkey - lo < total * 14 // 15 or o_orderkey - lo >= total - least(1000, total // 15))""",
    "poi_gauss": """
 e0 as (select min(vec_id) lo, max(vec_id) - min(vec_id) + 1 total from embeddings),
 e1 as (select vec_id, vec_id - lo pos, total, embedding e, unnest(range(32)) j from embeddings, e0),
 raw as (select vec_id * 32 + j id, round(e[2 * j + 1]::double * 1000000)::bigint x, round(e[2 * j + 2]::double * 1000000)::bigint y,
   pos >= total - 32 is_query from e1 where pos < total - 32 or (pos - total + 32) * 32 + j < 1000)""",
    "poi_skew": """
 e0 as (select min(event_id) lo, max(event_id) - min(event_id) + 1 total from events),
 e1 as (select lo, total, total * 9 // 10 n, greatest(1, (total - total * 9 // 10) // 1000) step from e0),
 raw as (select event_id id, round(value * 100)::bigint x, (hour(ts) * 3600 + minute(ts) * 60 + second(ts))::bigint y,
   event_id - lo >= n is_query from events, e1
   where event_id - lo < n or ((event_id - lo - n) % step = 0 and event_id - lo - n < step * least(total - n, 1000)))""",
    "poi_dup": """
 e1 as (select l_quantity, l_shipdate, row_number() over (order by l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice, l_quantity, l_shipdate) id from lineitem),
 raw as (select id, l_quantity::bigint x, day(l_shipdate)::bigint y, false is_query from e1)""",
}


def scaled(raw: str, keep: str, name: str = "pts") -> str:
    return f"""{name}_ends as (select min(x) x0, max(x) x1, min(y) y0, max(y) y1 from {raw}),
 {name} as (select {keep}, 1 + (x - x0) * {SIDE - 1} // greatest(x1 - x0, 1) qx, 1 + (y - y0) * {SIDE - 1} // greatest(y1 - y0, 1) qy from {raw}, {name}_ends)"""


def sets(name: str) -> str:
    """CTEs poi(poi_id, qx, qy) and q(query_id, qx, qy)."""
    return f"""{_RAW[name]}, {scaled('raw', 'id, is_query')},
 poi as materialized (select id poi_id, qx, qy from pts where not is_query), q as materialized (select id query_id, qx, qy from pts where is_query)"""


def users(name: str, n: int) -> str:
    """CTE us(user_id, qx, qy)."""
    if name == "users_uniform":
        raw = f"""u1 as (select round(l_extendedprice * 100)::bigint x, (l_shipdate::date - date '1970-01-01')::bigint y,
   row_number() over (order by l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice, l_quantity, l_shipdate) id from lineitem), ur as (select * from u1 where id <= {n})"""
    else:
        raw = f"""ur as (select event_id id, round(value * 100)::bigint x, (hour(ts) * 3600 + minute(ts) * 60 + second(ts))::bigint y from events
   order by (event_id * 48271) % 100003, event_id limit {n})"""
    return f"{raw}, {scaled('ur', 'id user_id', 'us')}"


MOVES = (
    "mr as (select event_id, user_id, ts, round(value * 100)::bigint x, (hour(ts) * 3600 + minute(ts) * 60 + second(ts))::bigint y from events), "
    + scaled("mr", "event_id, user_id, ts", "mv")
)


def hilbert(x: str, y: str, order: int = 20, bits: int = 31) -> str:
    """Key by turning the coordinates quadrant by quadrant."""
    top = (1 << order) - 1
    rx, ry = "((a.x >> b.d) & 1)", "((a.y >> b.d) & 1)"
    turned = lambda same, other: f"case when {ry} = 1 then {same} when {rx} = 1 then {top} - {other} else {other} end"
    return f"""list_reduce(list_transform(range({order - 1}, -1, -1), lambda i: {{'x': 0::bigint, 'y': 0::bigint, 'd': i::bigint}}),
  lambda a, b: {{'x': {turned('a.x', 'a.y')}, 'y': {turned('a.y', 'a.x')}, 'd': a.d + (1::bigint << (2 * b.d)) * xor(3 * {rx}, {ry})}},
  {{'x': ({x}) >> {bits - order}, 'y': ({y}) >> {bits - order}, 'd': 0::bigint}}).d"""


#: CTEs after ``poi``: hb(poi_id, qx, qy, hkey, rank, row, col), sz(n, t), root(bucket, hi_key).
HB = f"""hk as materialized (select poi_id, qx, qy, {hilbert('qx', 'qy')} hkey from poi),
 sz as (select count(*) n, (floor(sqrt(count(*) - 1)) + 1)::bigint t from poi),
 hr as (select *, row_number() over (order by hkey, poi_id) - 1 rank from hk),
 hb as materialized (select poi_id, qx, qy, hkey, rank, (rank % t)::int "row", (rank // t)::int col from hr, sz),
 root as materialized (select col bucket, max(hkey) hi_key from hb group by 1)"""

#: CTE after HB and ``q``: qc(query_id, qx, qy, col).
CHOSEN = f"""qk as materialized (select query_id, qx, qy, {hilbert('qx', 'qy')} h from q),
 qc as materialized (select query_id, qx, qy, coalesce(min(bucket) filter (where hi_key >= h), max(bucket)) col from qk, root group by all)"""

D2 = "(p.qx - u.qx) * (p.qx - u.qx) + (p.qy - u.qy) * (p.qy - u.qy)"

#: CTE truth(query_id, poi_id, d2) after ``poi`` and ``q``.
TRUTH = f"truth as materialized (select u.query_id, arg_min(p.poi_id, ({D2})::hugeint * 100000000 + p.poi_id) poi_id, min({D2}) d2 from poi p, q u group by 1)"

#: CTE got(query_id, poi_id, d2) after CHOSEN.
GOT = f"got as materialized (select u.query_id, arg_min(p.poi_id, ({D2})::hugeint * 100000000 + p.poi_id) poi_id, min({D2}) d2 from qc u join hb p on p.col = u.col group by 1)"


def best_cut(size: str, cap: str, g: str) -> str:
    """Feasible left size nearest to the middle, then smaller."""
    ok = f"(l + {cap} - 1) // {cap} + ({size} - l + {cap} - 1) // {cap} <= {g}"
    return f"list_sort(list_transform(list_filter(range(1, {size}), lambda l: {ok}), lambda l: {{'d': abs(2 * l - {size}), 'l': l}}))[1].l"


#: CTE cuts(node, depth, lo, hi, cut, buckets) after sz, recursive.
CUTS = f"""cuts as (
 select 1::bigint node, 0 depth, 0::bigint lo, n hi, case when n <= t then -1 else {best_cut('n', 't', 't')} end cut, t g, t from sz
 union all
 select * from (
  select node * 2 + side node, depth + 1, a lo, b hi, case when b - a <= t then -1 else a + {best_cut('(b - a)', 't', 'bg')} end cut, bg g, t from (
   select node, depth, t, side, case when side = 0 then lo else cut end a, case when side = 0 then cut else hi end b,
     case when side = 0 then (cut - lo + t - 1) // t else g - (cut - lo + t - 1) // t end bg
   from cuts, (select unnest([0, 1]) side) where cut >= 0)))"""


#: CTEs after ``cuts``, recursive: kd(node, poi_id, qx, qy) of every level, splits(node, axis, line), leaf, kq(query_id, .., node).
KD = """kd as (
 select 1::bigint node, poi_id, qx, qy from poi
 union all
 select 2 * k.node + (k.rn > c.cut - c.lo)::int, k.poi_id, k.qx, k.qy from (
   select *, row_number() over (partition by node order by case when wx >= wy then qx else qy end, poi_id) rn from (
     select node, poi_id, qx, qy, max(qx) over (partition by node) - min(qx) over (partition by node) wx, max(qy) over (partition by node) - min(qy) over (partition by node) wy from kd)) k
   join cuts c on c.node = k.node where c.cut >= 0),
 kw as (select *, row_number() over (partition by node order by case when wx >= wy then qx else qy end, poi_id) rn from (
   select node, poi_id, qx, qy, max(qx) over (partition by node) - min(qx) over (partition by node) wx, max(qy) over (partition by node) - min(qy) over (partition by node) wy from kd)),
 splits as materialized (select k.node, k.wx >= k.wy on_x, case when k.wx >= k.wy then k.qx else k.qy end line from kw k join cuts c on c.node = k.node where c.cut >= 0 and k.rn = c.cut - c.lo + 1),
 route as (select query_id, qx, qy, 1::bigint node from q
   union all select r.query_id, r.qx, r.qy, 2 * r.node + (case when s.on_x then r.qx else r.qy end >= s.line)::int from route r join splits s on s.node = r.node),
 kq as materialized (select r.* from route r join cuts c on c.node = r.node where c.cut < 0)"""


def rtree(quality: str, balance: float) -> str:
    """CTEs after sz, recursive: rb(path, b, poi_id, qx, qy) of every level, leaf, box, rq(query_id, qx, qy, path)."""
    size = lambda side: f"({side}w::double * {side}h)" if quality == "area" else f"({side}w + {side}h)::double"
    return f"""rb as (
 select '' path, t b, poi_id, qx, qy from poi, sz
 union all
 select path || case when rn <= best.r then '0' else '1' end, case when rn <= best.r then (best.r + t - 1) // t else b - (best.r + t - 1) // t end, poi_id, qx, qy from (
   select *, min(case when rn < k then {{'bad': bad, 's': {size('l')} + {size('r')}, 'a': axis, 'r': rn}} end) over (partition by path) best from (
     select *, case when (rn + t - 1) // t + (k - rn + t - 1) // t > b then 2 when least(rn, k - rn) < {balance}::double * k then 1 else 0 end bad,
       max(qx) over lw - min(qx) over lw lw, max(qy) over lw - min(qy) over lw lh, max(qx) over rw - min(qx) over rw rw, max(qy) over rw - min(qy) over rw rh from (
       select c.*, row_number() over (partition by path, axis order by v, poi_id) rn from (
         select rb.*, axis, case when axis = 1 then qx else qy end v, count(*) over (partition by path, axis) k, t from rb, (select unnest([1, 2]) axis), sz) c where k > t)
     window lw as (partition by path, axis order by rn rows between unbounded preceding and current row), rw as (partition by path, axis order by rn rows between 1 following and unbounded following))) z
 where axis = best.a),
 leaf as materialized (select path, poi_id, qx, qy, k from (select *, count(*) over (partition by path) k from rb), sz where k <= t),
 box as materialized (select path, min(qx) xlo, min(qy) ylo, max(qx) xhi, max(qy) yhi from leaf group by 1),
 rq as materialized (select query_id, qx, qy, o.p path from (select query_id, any_value(qx) qx, any_value(qy) qy, min({{'d': greatest(xlo - qx, qx - xhi, 0) * greatest(xlo - qx, qx - xhi, 0) + greatest(ylo - qy, qy - yhi, 0) * greatest(ylo - qy, qy - yhi, 0), 'a': (xhi - xlo)::hugeint * (yhi - ylo), 'p': path}}) o from q, box group by 1))"""


def lattice(g: int, each: int) -> str:
    """CTE probe(px, py, cell_row, cell_col): ``each`` x ``each`` places in every cell of a grid."""
    at = f"1 + (2 * i + 1) * {SIDE}::bigint // {2 * g * each}"
    return f"""axis as (select {at} v, ({at} - 1) * {g} // {SIDE} cell from (select unnest(range({g * each})) i)),
 probe as materialized (select a.v px, b.v py, b.cell::int cell_row, a.cell::int cell_col from axis a, axis b)"""


#: CTE seen(px, py, cell_row, cell_col, o) after ``poi`` and ``probe``: the nearest place of each probe, of two the lower.
SEEN = "seen as materialized (select px, py, cell_row, cell_col, min({'d': (qx - px) * (qx - px) + (qy - py) * (qy - py), 'x': qx, 'y': qy}) o from probe, (select distinct qx, qy from poi) group by all)"
