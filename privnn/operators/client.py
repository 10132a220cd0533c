"""The user's side of an oblivious fetch: requests and decoding. Keys stay here."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.residues import Keys, is_square, request, squares, to_bytes


def request_frame(spark: SparkSession, keys: Keys, cols: int, wanted: int, query_id: int = 0, seed: int = 1) -> DataFrame:
    """(query_id, col, y): what goes over the wire. Its size is the same for every wanted column."""
    y = request(keys, cols, wanted, seed)
    return spark.createDataFrame([(query_id, j, to_bytes(v, keys.bits)) for j, v in enumerate(y)], "query_id long, col int, y binary")


def decode_objects(replies: DataFrame, keys: Keys, m: int = 64) -> DataFrame:
    """(query_id, row, obj), m a multiple of 8, of replies as ``server.product`` sends them: the bits of an object one after
    another, so many users' objects are put together where they arrive. Equal numbers of a batch are tested once."""

    def run(batches):
        rest: list[pa.RecordBatch] = []
        for batch in batches:
            whole = pa.Table.from_batches([*rest, batch]).combine_chunks()
            full = whole.num_rows - whole.num_rows % m
            rest = whole.slice(full).to_batches()
            if full:
                yield objects(whole.slice(0, full))
        if rest:
            raise ValueError("bits of an object must stay in one task")

    def objects(table):
        ids = [table.column(i).to_numpy().reshape(-1, m) for i in range(3)]
        if any((x != x[:, :1]).any() for x in ids[:2]) or (ids[2] != np.arange(m)).any():
            raise ValueError("bits of an object must follow each other")
        zs = table.column(3).to_pylist()
        known = {z: i for i, z in enumerate(dict.fromkeys(zs))}
        bits = ~np.array(squares([int.from_bytes(z, "big") for z in known], keys), bool)
        packed = np.packbits(bits[np.fromiter(map(known.__getitem__, zs), np.int64, len(zs))].reshape(-1, m), axis=1)
        return pa.RecordBatch.from_arrays([pa.array(ids[0][:, 0], pa.int64()), pa.array(ids[1][:, 0], pa.int32()), pa.array([x.tobytes() for x in packed], pa.binary())], ["query_id", "row", "obj"])

    return replies.select("query_id", "row", "bit", "z").mapInArrow(run, "query_id long, row int, obj binary")


def decode_bits(replies: DataFrame, keys: Keys) -> DataFrame:
    """(query_id, row, bit, value): a square stands for 0. One prime is tested, as every reply has Jacobi symbol 1."""

    def run(batches):
        for batch in batches:
            value = [0 if is_square(int.from_bytes(z, "big"), keys, both=False) else 1 for z in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(value, pa.int32())], ["query_id", "row", "bit", "value"])

    return replies.select("query_id", "row", "bit", "z").mapInArrow(run, "query_id long, row int, bit int, value int")


def assemble(bits: DataFrame, m: int = 64) -> DataFrame:
    """(query_id, row, obj) from decoded bits, m a multiple of 8."""
    whole = bits.groupBy("query_id", "row").agg(F.sort_array(F.collect_list(F.struct("bit", "value"))).alias("b"))
    text = F.array_join(F.transform("b.value", lambda v: v.cast("string")), "")
    octets = F.transform(F.sequence(F.lit(0), F.lit(m // 8 - 1)), lambda i: F.lpad(F.conv(F.substring(text, i * 8 + 1, F.lit(8)), 2, 16), 2, "0"))
    return whole.select("query_id", "row", F.unhex(F.array_join(octets, "")).alias("obj"))
