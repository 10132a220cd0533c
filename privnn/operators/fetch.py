"""Oblivious fetch end to end, its recursive variant, and its twin in clear."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codec
from ..functions.residues import Keys, make_keys, request
from . import client, server


def fetch_clear(matrix: DataFrame, targets: DataFrame) -> DataFrame:
    """targets(query_id, col) joined with the column's rows: same answer, no privacy; for analytics about the method."""
    return matrix.join(targets, "col")


def fetch_column(objects: DataFrame, keys: Keys, col: int, cols: int, m: int = 64, variant: str = "ones", query_id: int = 0, seed: int = 1) -> DataFrame:
    """(query_id, row, obj) of one column, all rows; rows that store nothing there give zeros."""
    y = request(keys, cols, col, seed)
    replies = server.product(objects, {query_id: y}, keys.n, m, variant)
    return client.assemble(client.decode_bits(replies, keys), m)


def fetch_object(objects: DataFrame, keys: Keys, row: int, col: int, cols: int, m: int = 64, seed: int = 1) -> DataFrame:
    """One object: the whole reply travels, only the wanted row is decoded."""
    y = request(keys, cols, col, seed)
    replies = server.product(objects, {0: y}, keys.n, m).where(F.col("row") == row)
    return client.assemble(client.decode_bits(replies, keys), m)


def fetch_columns(objects: DataFrame, targets: DataFrame, rows: int, cols: int, k: int = 256, m: int = 64, seed: int = 1, keys: Keys | None = None) -> DataFrame:
    """(query_id, row, qx, qy) for targets(query_id, col): one request each, all against one scan. Dummies are dropped.

    Targets are the users' own, a handful a batch, so they are collected: each user makes a request with its keys.
    """
    keys = keys or make_keys(k, seed)
    wanted = {r["query_id"]: request(keys, cols, r["col"], seed + i) for i, r in enumerate(targets.collect())}
    replies = server.product(objects, wanted, keys.n, m)
    got = client.assemble(client.decode_bits(replies, keys), m)
    return got.select("query_id", "row", codec.decode_x(F.col("obj")).alias("qx"), codec.decode_y(F.col("obj")).alias("qy")).where("qx <> 0")


def fetch_recursive(bits: DataFrame, keys: Keys, row: int, col: int, rows: int, cols: int, seed: int = 1) -> tuple[int, dict[str, int]]:
    """One bit of bits(row, col, v), the wanted row hidden too: replies of the first level are the objects of a second.

    Returns the bit, and the bits sent by this way and by the flat one with the products made.
    """
    import random

    spark, k = bits.sparkSession, keys.bits
    y = request(keys, cols, col, seed)
    first = server.product(bits.select("row", "col", F.when(F.col("v") == 1, F.unhex(F.lit("01"))).otherwise(F.unhex(F.lit("00"))).alias("obj")), {0: y}, keys.n, 8)
    plane = first.where("bit = 7").select("row", "z")
    # second level: the k-bit replies, laid out r2 x s2; the wanted one is row ``row``
    width = -(-k // 8) * 8
    r2 = max(1, math.isqrt(max(0, math.ceil(rows / k) - 1)) + 1)
    s2 = -(-rows // r2)
    level2 = plane.select(F.expr(f"cast(row % {r2} as int)").alias("row"), F.expr(f"cast(row div {r2} as int)").alias("col"), F.col("z").alias("obj"))
    keys2 = make_keys(k, seed + 7)
    y2 = request(keys2, s2, row // r2, random.Random(seed).randrange(1 << 30))
    second = server.product(level2, {0: y2}, keys2.n, width).where(F.col("row") == row % r2)
    z = client.assemble(client.decode_bits(second, keys2), width).first()["obj"]
    from ..functions.residues import is_square

    bit = 0 if is_square(int.from_bytes(z, "big"), keys) else 1
    sent = {"flat_bits": k * (cols + rows), "recursive_bits": k * (cols + s2) + k * width * r2, "flat_products": rows * cols, "recursive_products": rows * cols + rows * width}
    return bit, sent
