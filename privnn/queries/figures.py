"""Queries: the experiment workloads. Their numbers are measured or fitted, so most have no SQL twin."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import workloads as w
from . import sql
from .nearest import SKEW, _ERR
from .registry import query

query("w01_vary_k")(lambda s, d: w.vary_k(s, d))
query("w02_vary_n")(lambda s, d: w.vary_n(s, d))
query("w03_error_hb", f"{_ERR} select 'hb' \"method\", 'exact_rate' metric, round(avg((g.d2 = t.d2)::int), 6) \"value\" from got g join truth t using (query_id)")(lambda s, d: w.error(s, d, ("poi_skew",), ("hb",)).where("metric = 'exact_rate'").select("method", "metric", F.round("value", 6).alias("value")))
query("w03_error")(lambda s, d: w.error(s, d))
query("w04_grid_table")(lambda s, d: w.grid_table(s, d))
query("w05_gx_vary_k")(lambda s, d: w.vary_k(s, d, ("hb", "gx")))
query("w06_gx_vary_n")(lambda s, d: w.vary_n(s, d, ("hb", "gx")))
query("w07_plan_gain")(lambda s, d: w.plan_gain(s, d))
query("w08_speedup")(lambda s, d: w.speedup(s, d))
query("w09_client_cost")(lambda s, d: w.client_cost(s, d))
query("w09_client_cost_n")(lambda s, d: w.client_cost_n(s, d))
query("w10_disclosure_users")(lambda s, d: w.disclosure(s, d))
query("w11_disclosure_k")(lambda s, d: w.disclosure(s, d, counts=(16_000,), ks=(2, 5, 10, 20, 50, 100)))
query("w12_shape_ablation")(lambda s, d: w.shape_ablation(s, d))
query("w13_granularity_curve")(lambda s, d: w.granularity_curve(s, d))
query("w14_correlation")(lambda s, d: w.correlation(s, d))
query("w15_recursion")(lambda s, d: w.recursion(s, d))
_TENTHS = f"with {sql.sets(SKEW)}, nn as (select (count(*) * f // 100)::bigint n from poi, (select unnest([10, 25, 50, 75, 100]) f) group by f), pr as (select qx, qy, row_number() over (order by poi_id) i from poi), c as (select n, sum(bit_count(qx) + bit_count(qy))::bigint products from pr, nn where i <= n group by 1)"
query("w02_counts", f"{_TENTHS} select n, products, 768 * 65 * (floor(sqrt(n - 1)) + 1)::bigint comm_bits from c")(lambda s, d: _counts(w.vary_n(s, d, ("hb",), ("poi_skew",), timed=False)))
query("disclosed_all", f"with {sql.sets(SKEW)}, {sql.HB}, {sql.CHOSEN}, c as (select col, count(*) c from hb group by 1) select round(avg(c), 6) hb_mean, max(c) hb_most from qc join c using (col)")(lambda s, d: _hb_disclosed(s, d))


def _hb_disclosed(s, d):
    from ..operators import approx, measures
    from .nearest import _asks, _index

    ix = _index(s, d)
    seen = measures.disclosed(ix.matrix, approx.choose_column(ix, _asks(s, d)).select("query_id", "col"))
    return seen.agg(F.round(F.avg("distinct"), 6).alias("hb_mean"), F.max("distinct").alias("hb_most"))


def _counts(rows):
    wide = rows.where("metric in ('products', 'comm_bits')").groupBy("n").pivot("metric", ["products", "comm_bits"]).agg(F.first("value"))
    return wide.select("n", F.col("products").cast("long").alias("products"), F.col("comm_bits").cast("long").alias("comm_bits"))
