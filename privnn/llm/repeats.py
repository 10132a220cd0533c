"""Skeleton shared by the two exact repeat removers: map to packed slices, decide, bring the decision to the texts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import join_packed, lean, pack, packed_batches, rebalanced, runs, split_by, to_slices

NULL_ID = -(1 << 63)
DECIDED = -1  # slice of rows that carry runs already known to repeat something earlier


def keyed(docs: DataFrame, id_col: str, text_col: str, carry: list[str]) -> DataFrame:
    """The id (null as the least long), the text and what is carried along, as _c0, _c1, .."""
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"), *[F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)])


def carried(base: DataFrame, carry: list[str], taken: list[str]) -> tuple[list[str], str]:
    """Names of the carried columns, ``_in`` appended to those that the result has too, and their part of the schema."""
    names = [f"{c}_in" if c in taken else c for c in carry]
    kinds = dict(base.dtypes)
    return names, "".join(f", `{name}` {kinds[f'_c{i}']}" for i, name in enumerate(names))


def size_of(docs: DataFrame) -> int:
    return int(docs.agg(F.sum(F.octet_length("_text"))).first()[0] or 0)


def decided_rows(doc, start, count):
    """Runs known to repeat, as rows of the packed shuffle; they only pass through."""
    if len(doc):
        d, s, c = runs(doc, start, count)
        for lo in range(0, len(d), 1 << 18):
            yield DECIDED - int(d[lo] & 1023), pack(d[lo : lo + (1 << 18)], s[lo : lo + (1 << 18)], c[lo : lo + (1 << 18)])


def removal(docs: DataFrame, find, decide, finish, schema: str, total_bytes: int) -> DataFrame:
    """``find`` maps (ids, texts) to (slice, blob) rows, ``decide`` a task's blobs to runs, ``finish`` texts and runs to rows."""
    spark = docs.sparkSession
    slices = slots = rebalanced(spark, total_bytes) | 1

    def settle(batches):
        def rows():
            held, known = [], []
            for batch in batches:
                for s, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    (known if s < 0 else held).append(blob)
            found = []
            if known:
                found.append(tuple(join_packed(known)))
            if held:
                found.extend(decide(held))
            if found:
                doc, start, count = (np.concatenate(x) for x in zip(*found, strict=True))
                for slot, at in split_by(np.mod(doc, slots), slots) if len(doc) else ():
                    yield slot, pack(*runs(doc[at], start[at], count[at]))

        yield from packed_batches(rows(), ["_slot", "_runs"], [pa.int64(), pa.binary()])

    def close(left: pa.Table, right: pa.Table) -> pa.Table:
        blobs = right.column("_runs").to_pylist()
        doc, start, count = join_packed(blobs) if blobs else (np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int32))
        order = np.argsort(doc, kind="stable")
        doc, start, count = doc[order], start[order], count[order]
        ids = left.column("_id").to_numpy()
        lo, hi = np.searchsorted(doc, ids), np.searchsorted(doc, ids, "right")
        return finish(left, lambda i: (start[lo[i] : hi[i]].astype(np.int64), count[lo[i] : hi[i]].astype(np.int64)))

    packed = docs.select("_id", "_text").mapInArrow(lean(find(slices)), "slice int, blob binary")
    decided = to_slices(packed, slices).mapInArrow(lean(settle), "_slot long, _runs binary")
    held = docs.withColumn("_slot", F.expr(f"pmod(_id, {slots})"))
    return held.groupBy("_slot").cogroup(decided.groupBy("_slot")).applyInArrow(close, schema)


def original_ids(ids: pa.ChunkedArray) -> pa.Array:
    x = ids.to_numpy()
    return pa.array(x, pa.int64(), mask=x == NULL_ID)


def covered(n: int, start: np.ndarray, count: np.ndarray, width: int) -> np.ndarray:
    """Which of n positions lie in a window of ``width`` that begins in one of the runs."""
    step = np.zeros(n + 1, np.int64)
    np.add.at(step, start, 1)
    np.add.at(step, np.minimum(start + count + width - 1, n), -1)
    return np.cumsum(step[:n]) > 0
