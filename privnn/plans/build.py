"""Multiplication plans made offline from data alone: each row as shared partial products and a rest."""

from __future__ import annotations

from collections import OrderedDict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import mining, server


def order_itemsets(itemsets: DataFrame) -> DataFrame:
    """``itemsets`` with ``itemset_id`` from 1 within a block: longest first, then higher support, then columns."""
    from pyspark.sql import Window

    w = Window.partitionBy("block").orderBy(F.desc("len"), F.desc("support"), "cols")
    return itemsets.withColumn("itemset_id", F.row_number().over(w))


def build(tx: DataFrame, itemsets: DataFrame, block_cols: int = 8) -> DataFrame:
    """(row, bit, block, mask, parts, rest): greedy cover of each transaction block by its block's itemsets in order.

    Plans depend on a block's bitmap only, so they are made once for each distinct bitmap and joined back. ``parts``
    are itemset bitmaps, ``rest`` the bitmap left over.
    """
    masks = mining.block_masks(tx, block_cols)
    ordered = order_itemsets(itemsets.where("len >= 2")).groupBy("block").agg(F.sort_array(F.collect_list(F.struct("itemset_id", "mask"))).alias("sets"))
    distinct = masks.select("block", "mask").distinct().join(ordered, "block", "left")

    def take(state, s):
        fits = (state["rest"].bitwiseAND(s["mask"]) == s["mask"]) & (state["rest"] != 0)
        return F.struct(F.when(fits, state["rest"].bitwiseXOR(s["mask"])).otherwise(state["rest"]).alias("rest"), F.when(fits, F.concat(state["parts"], F.array(s["mask"]))).otherwise(state["parts"]).alias("parts"))

    start = F.struct(F.col("mask").alias("rest"), F.array().cast("array<bigint>").alias("parts"))
    empty = F.array().cast("array<struct<itemset_id:int,mask:bigint>>")
    planned = distinct.withColumn("p", F.aggregate(F.coalesce("sets", empty), start, take))
    return masks.join(planned.select("block", "mask", F.col("p.parts").alias("parts"), F.col("p.rest").alias("rest")), ["block", "mask"])


def multiplications(plans: DataFrame) -> DataFrame:
    """(naive, planned, saved): products of numbers without and with the plan; each partial product is made once.

    A row of p factors costs p - 1 products, or p when counted against the empty product as here.
    """
    naive = F.sum(F.bit_count("mask")).cast("long").alias("naive")
    rows = F.sum(F.size("parts") + F.bit_count("rest")).cast("long").alias("rows")
    a = plans.agg(naive, rows)
    b = plans.select("block", F.explode("parts").alias("p")).distinct().agg(F.coalesce(F.sum(F.bit_count("p") - 1), F.lit(0)).cast("long").alias("tables"))
    both = a.crossJoin(b)
    return both.select("naive", (F.col("rows") + F.col("tables")).alias("planned"), (1 - (F.col("rows") + F.col("tables")) / F.col("naive")).alias("saved"))


def product_planned(matrix: DataFrame, requests: dict[int, list[int]], n_mod: int, itemsets: dict[int, list[int]], block_cols: int = 8, m: int = 64, ready: bool = False) -> DataFrame:
    """Replies by plan: itemsets(block -> bitmaps, longest first) are broadcast; partial products are kept in a table
    that is filled at first use in a partition and lives for the request."""
    size = (n_mod.bit_length() + 7) // 8
    if sum(map(len, requests.values())) * size + 40 * sum(map(len, itemsets.values())) > server.BROADCAST_BYTES:
        raise ValueError("requests and itemsets exceed the broadcast bound")
    shared = matrix.sparkSession.sparkContext.broadcast((requests, n_mod, itemsets))

    def run(batches):
        ys, n, sets = shared.value
        plans: dict[tuple[int, int], tuple[list[int], int]] = {}
        tables: dict[int, dict[tuple[int, int], int]] = {q: {} for q in ys}

        def plan(block, mask):
            known = plans.get((block, mask))
            if known is None:
                rest, parts = mask, []
                for s in sets.get(block, ()):
                    if not rest:
                        break
                    if rest & s == s:
                        parts.append(s)
                        rest ^= s
                known = plans[block, mask] = (parts, rest)
            return known

        def factors(y, block, bits):
            base, z = block * block_cols, None
            while bits:
                low = bits & -bits
                f = y[base + low.bit_length() - 1]
                z = f if z is None else z * f % n
                bits ^= low
            return 1 if z is None else z

        def rows():
            full = (1 << block_cols) - 1
            for row, held in server._by_row(batches):
                planes = server._columns([(c, int.from_bytes(o, "big")) for c, o in held], m)
                for q, y in ys.items():
                    table = tables[q]
                    for bit, s in enumerate(planes):
                        z, block = 1, 0
                        while s:
                            mask = s & full
                            if mask:
                                parts, rest = plan(block, mask)
                                for p in parts:
                                    v = table.get((block, p))
                                    if v is None:
                                        v = table[block, p] = factors(y, block, p)
                                    z = z * v % n
                                if rest:
                                    z = z * factors(y, block, rest) % n
                            s >>= block_cols
                            block += 1
                        yield q, row, bit, z

        yield from server._emit(rows(), size)

    return (matrix if ready else server.arranged(matrix)).mapInArrow(run, server.SCHEMA)


def as_dictionary(itemsets: DataFrame) -> dict[int, list[int]]:
    """Itemsets for ``product_planned``; their number was bounded by ``apriori``'s ``max_sets``."""
    out: dict[int, list[int]] = OrderedDict()
    for r in order_itemsets(itemsets.where("len >= 2")).orderBy("block", "itemset_id").select("block", "mask").collect():
        out.setdefault(r["block"], []).append(r["mask"])
    return dict(out)
