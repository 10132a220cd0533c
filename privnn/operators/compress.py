"""Deflated replies."""

from __future__ import annotations

import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def deflate(replies: DataFrame, level: int = 6, chunk: int = 4 << 20) -> DataFrame:
    """(query_id, raw_bytes, sent_bytes): replies of a query in a task deflated as one stream after every ``chunk`` bytes."""

    def run(batches):
        held: dict[int, list] = {}  # query: deflater, raw bytes, sent bytes of the open stream

        def closed(q):
            z, raw, sent = held.pop(q)
            return q, raw, sent + len(z.flush())

        def rows():
            for batch in batches:
                for q, z in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    s = held.setdefault(q, [zlib.compressobj(level), 0, 0])
                    s[1], s[2] = s[1] + len(z), s[2] + len(s[0].compress(z))
                    if s[1] >= chunk:
                        yield closed(q)
            for q in list(held):
                yield closed(q)

        out = list(rows())  # one row a stream
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], pa.int64()) for i in range(3)], ["query_id", "raw", "sent"])

    parts = replies.select("query_id", "z").mapInArrow(run, "query_id long, raw long, sent long")
    return parts.groupBy("query_id").agg(F.sum("raw").alias("raw_bytes"), F.sum("sent").alias("sent_bytes"))


def distinct_bound(replies: DataFrame) -> DataFrame:
    """(query_id, replies, distinct): equal numbers, from equal bit rows and dummies, are what compresses."""
    return replies.groupBy("query_id").agg(F.count(F.lit(1)).alias("replies"), F.countDistinct("z").alias("distinct"))
