"""SQL functions of the library: register once a session, then use them by name."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, udtf

from . import residues


@arrow_udf(T.IntegerType())
def jacobi(y: pa.Array, n: pa.Array) -> pa.Array:
    """Jacobi symbol of two longs."""
    return pa.array([residues.jacobi(a, b) for a, b in zip(y.to_pylist(), n.to_pylist(), strict=True)], pa.int32())


@udtf(returnType=T.StructType([T.StructField("slot", T.IntegerType()), T.StructField("qx", T.LongType()), T.StructField("qy", T.LongType())]))
class DecodeCell:
    """The POIs of a padded cell record; dummies are left out."""

    def eval(self, obj: bytes):
        for i in range(0, len(obj or b""), 8):
            x, y = int.from_bytes(obj[i : i + 4], "big"), int.from_bytes(obj[i + 4 : i + 8], "big")
            if x:
                yield i // 8, x, y


@udtf(returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("place", T.IntegerType())]))
class Probes:
    """Places read by a binary search for the ``wanted``-th of ``n`` items."""

    def eval(self, n: int, wanted: int):
        lo, hi, step = 0, n - 1, 0
        while lo <= hi:
            mid = (lo + hi) // 2
            yield step, mid
            step += 1
            if mid == wanted:
                return
            lo, hi = (mid + 1, hi) if mid < wanted else (lo, mid - 1)


def register(spark: SparkSession) -> None:
    spark.udf.register("jacobi", jacobi)
    spark.udtf.register("decode_cell", DecodeCell)
    spark.udtf.register("probe_trace", Probes)
    spark.sql("create or replace temporary function dist2(ax bigint, ay bigint, bx bigint, by bigint) returns bigint return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)")
    spark.sql("create or replace temporary function grid_cell(q bigint, g bigint) returns bigint return (q - 1) * g div 2147483647")
    spark.sql("create or replace temporary function modmul(a decimal(38,0), b decimal(38,0), n decimal(38,0)) returns decimal(38,0) return (a * b) % n")
    inv = "(shiftright(s, 1) & 1)"
    a, b = (f"((shiftright({c}, 11 + i) & 1) ^ {inv})" for c in ("qx", "qy"))
    bx, by = f"({a} + (s & 1) * ({b} - {a}))", f"({b} + (s & 1) * ({a} - {b}))"
    key = f"(shiftright(s, 2) * 4 + ((3 * {bx}) ^ {by}))"
    flags = f"(((s & 1) ^ (1 - {by})) + 2 * ({inv} ^ ((1 - {by}) * {bx})))"
    spark.sql(f"create or replace temporary function hilbert_key(qx bigint, qy bigint) returns bigint return shiftright(aggregate(sequence(19, 0, -1), 0L, (s, i) -> {key} * 4 + {flags}), 2)")
