"""Frequent itemsets over the columns of a matrix: which partial products many rows share."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codec
from .ranking import reliable

MAX_BLOCK = 62


def transactions(matrix: DataFrame) -> DataFrame:
    """(row, bit, cols) of matrix(row, col, obj of 64 bits): the columns with a 1 in each row of each bit plane, sorted."""
    bits = matrix.select("row", "col", F.posexplode(codec.bit_list(F.col("obj"))).alias("bit", "v")).where("v = 1")
    return bits.groupBy("row", "bit").agg(F.sort_array(F.collect_list("col")).alias("cols"))


def block_masks(tx: DataFrame, block_cols: int) -> DataFrame:
    """(row, bit, block, mask): each transaction cut into blocks of neighbouring columns, as bitmaps."""
    if not 1 <= block_cols <= MAX_BLOCK:
        raise ValueError(f"block_cols must be 1 to {MAX_BLOCK}")
    item = tx.select("row", "bit", F.explode("cols").alias("c"))
    return item.groupBy("row", "bit", F.expr(f"c div {block_cols}").cast("int").alias("block")).agg(F.sum(F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("c") % block_cols).cast("int"))).alias("mask"))


def apriori(tx: DataFrame, min_support: float, total: int, min_len: int = 1, max_len: int | None = None, max_sets: int = 1_000_000, block_cols: int = 8) -> DataFrame:
    """(block, mask, cols, len, support): itemsets in at least ``min_support`` of ``total`` transactions, within blocks.

    Equal bitmaps are counted first, so a level tests candidates against at most 2^block_cols rows a block. Candidates
    of a level join on all items but the last; those with an infrequent subset are pruned by count. More than
    ``max_sets`` in a level raise an error, so that "frequent" is never silently partial.
    """
    least = max(1, math.ceil(min_support * total))
    masks = reliable(block_masks(tx, block_cols).groupBy("block", "mask").agg(F.count(F.lit(1)).alias("n")))
    bit = lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i)
    single = masks.select("block", "n", F.explode(F.sequence(F.lit(0), F.lit(block_cols - 1))).alias("i"), "mask").where(F.col("mask").bitwiseAND(bit(F.col("i"))) != 0)
    level = single.groupBy("block", "i").agg(F.sum("n").alias("support")).where(F.col("support") >= least).select("block", bit(F.col("i")).alias("mask"), F.lit(0).cast("long").alias("head"), F.col("i").alias("last"), "support")
    level, length, found = reliable(level), 1, None
    while True:
        size = level.count()
        if not size:
            break
        if size > max_sets:
            raise ValueError(f"{size} itemsets of length {length} exceed {max_sets}")
        if length >= min_len:
            part = level.select("block", "mask", F.lit(length).alias("len"), "support")
            found = part if found is None else found.unionByName(part)
        if max_len and length >= max_len:
            break
        a, b = level.alias("a"), level.alias("b")
        pairs = a.join(b, (F.col("a.block") == F.col("b.block")) & (F.col("a.head") == F.col("b.head")) & (F.col("a.last") < F.col("b.last")))
        cands = pairs.select(F.col("a.block").alias("block"), F.col("a.mask").bitwiseOR(F.col("b.mask")).alias("mask"), F.col("a.mask").alias("head"), F.col("b.last").alias("last"))
        subsets = cands.select("block", "mask", F.explode(F.sequence(F.lit(0), F.lit(block_cols - 1))).alias("i")).where(F.col("mask").bitwiseAND(bit(F.col("i"))) != 0)
        known = subsets.select("block", "mask", F.col("mask").bitwiseXOR(bit(F.col("i"))).alias("sub")).join(level.select("block", F.col("mask").alias("sub")), ["block", "sub"])
        whole = known.groupBy("block", "mask").count().where(F.col("count") == length + 1).select("block", "mask")
        cands = cands.join(whole, ["block", "mask"])
        hits = masks.withColumnRenamed("mask", "t").join(cands, "block").where(F.col("t").bitwiseAND(F.col("mask")) == F.col("mask"))
        level = reliable(hits.groupBy("block", "mask", "head", "last").agg(F.sum("n").alias("support")).where(F.col("support") >= least))
        length += 1
    if found is None:
        found = level.select("block", "mask", F.lit(0).alias("len"), "support")
    items = F.filter(F.sequence(F.lit(0), F.lit(block_cols - 1)), lambda i: F.col("mask").bitwiseAND(bit(i)) != 0)
    return found.withColumn("cols", F.transform(items, lambda i: (i + F.col("block") * block_cols).cast("int")))


def fpgrowth(tx: DataFrame, min_support: float, total: int, block_cols: int = 8) -> DataFrame:
    """(cols, support): the same sets by pattern growth, for cross-checking; transactions are blocks of columns."""
    from pyspark.ml.fpm import FPGrowth

    item = tx.select("row", "bit", F.explode("cols").alias("c"))
    cut = item.groupBy("row", "bit", F.expr(f"c div {block_cols}").alias("block")).agg(F.collect_list("c").alias("items"))
    least = max(1, math.ceil(min_support * total))
    n = cut.count()
    model = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / max(1, n), minConfidence=1.0).fit(cut)
    return model.freqItemsets.select(F.sort_array(F.transform("items", lambda c: c.cast("int"))).alias("cols"), F.col("freq").alias("support"))


def cutoffs(k: int, lookups: int = 20_000) -> dict[str, float]:
    """Microseconds of a product and of a table look-up on this machine, and the least length worth a look-up."""
    import random

    rng = random.Random(k)
    n, xs = rng.getrandbits(k) | 1 << (k - 1) | 1, [rng.getrandbits(k) for _ in range(256)]
    t, z = time.perf_counter(), 1
    for i in range(lookups):
        z = z * xs[i & 255] % n
    mult = (time.perf_counter() - t) / lookups
    table = {i: xs[i & 255] for i in range(4096)}
    t = time.perf_counter()
    for i in range(lookups):
        table[i & 4095]
    look = (time.perf_counter() - t) / lookups
    return {"mult_us": mult * 1e6, "lookup_us": look * 1e6, "min_len": 2 if look < mult else math.ceil(look / mult) + 1}
