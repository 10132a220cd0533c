"""The server's side of an oblivious fetch: products of request numbers over matrix rows.

Functions here get the matrix, the modulus and requests; never a key or a wanted column.
"""

from __future__ import annotations

from collections import OrderedDict

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .parallel import partition_rows
from .ranking import reliable

#: Requests are broadcast up to this size; larger ones are cut into column tiles by ``product_tiled``.
BROADCAST_BYTES = 256 << 20
BROADCAST_ROWS = 2_000_000


def _bits(value: int, m: int):
    """Places of the 1 bits, the highest bit being place 0."""
    if m > 512:
        yield from np.flatnonzero(np.unpackbits(np.frombuffer(value.to_bytes(-(-m // 8), "big"), np.uint8))[-m % 8 :]).tolist()
        return
    while value:
        low = value & -value
        yield m - low.bit_length()
        value ^= low


def _by_row(batches):
    """(row, [(col, object)]) from batches sorted by row."""
    row, held = None, []
    for batch in batches:
        for r, c, o in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            if r != row:
                if held:
                    yield row, held
                row, held = r, []
            held.append((c, o))
    if held:
        yield row, held


def _emit(rows, width: int):
    part = []
    for x in rows:
        part.append(x)
        if len(part) >= 20_000:
            yield _batch(part, width)
            part = []
    if part:
        yield _batch(part, width)


def _batch(part, width):
    q, r, b, z = zip(*part, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(r, pa.int32()), pa.array(b, pa.int32()), pa.array([x.to_bytes(width, "big") for x in z], pa.binary())], ["query_id", "row", "bit", "z"])


SCHEMA = "query_id long, row int, bit int, z binary"


def arranged(matrix: DataFrame, parts: int | None = None, weight: str = "ones") -> DataFrame:
    """The matrix by whole rows in ``parts`` partitions, balanced by 1 bits or by rows, and sorted by row.

    The cut is one number a row, and rows number about the square root of the objects; it is broadcast up to
    BROADCAST_ROWS of them and joined beyond.
    """
    p = parts or int(matrix.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cut = reliable(partition_rows(matrix, p, weight).select("row", "part"))
    side = F.broadcast(cut) if cut.count() <= BROADCAST_ROWS else cut
    return matrix.select("row", "col", "obj").join(side, "row").repartitionById(p, F.col("part")).sortWithinPartitions("row").select("row", "col", "obj")


def product(matrix: DataFrame, requests: dict[int, list[int]], n_mod: int, m: int = 64, variant: str = "ones", width: int = 8, parts: int | None = None, ready: bool = False, cache: int = 4096) -> DataFrame:
    """z(query_id, row, bit) of all requests over one scan of matrix(row, col, obj).

    Variants: ``ones`` multiplies for 1 bits only, ``squares`` also by the square of the number for 0 bits of stored
    objects, ``blocks`` looks partial products of ``width`` neighbouring columns up in tables made once a partition,
    ``cached`` keeps the last ``cache`` partial products of the bits met so far. All give replies that decode alike;
    all but ``squares`` give the same numbers. ``ready`` tells that ``arranged`` has dealt the matrix already.
    """
    size = (n_mod.bit_length() + 7) // 8
    total = sum(len(y) for y in requests.values()) * size
    if total > BROADCAST_BYTES:
        raise ValueError("requests exceed the broadcast bound; use product_tiled")
    shared = matrix.sparkSession.sparkContext.broadcast((requests, n_mod))

    def run(batches):
        ys, n = shared.value
        tables: dict = {}

        if variant == "ones" and len(ys) > 1:
            for row, held in _by_row(batches):
                yield from _many(row, [(c, int.from_bytes(o, "big")) for c, o in held], ys, n, m, size)
            return

        def rows():
            for row, held in _by_row(batches):
                values = [(c, int.from_bytes(o, "big")) for c, o in held]
                for q, y in ys.items():
                    for bit, z in enumerate(ROW[variant](values, y, n, m, width, tables.setdefault(q, OrderedDict()), cache)):
                        yield q, row, bit, z

        yield from _emit(rows(), size)

    return (matrix if ready else arranged(matrix, parts)).mapInArrow(run, SCHEMA)


def _ones(values, y, n, m, width, table, cache):
    acc = [1] * m
    for c, v in values:
        f = y[c]
        for b in _bits(v, m):
            acc[b] = acc[b] * f % n
    return acc


def _many(row, values, ys, n, m, size):
    """``ones`` for many requests: the columns of each bit are read off the row once, equal sets are multiplied once."""
    sets: list[list[int]] = [[] for _ in range(m)]
    for c, v in values:
        for b in _bits(v, m):
            sets[b].append(c)
    number = {s: i for i, s in enumerate(dict.fromkeys(map(tuple, sets)))}
    which, todo = [number[tuple(s)] for s in sets], list(ys.items())
    for start in range(0, len(todo), max(1, 20_000 // m)):
        some, out = todo[start : start + max(1, 20_000 // m)], []
        for _, y in some:
            made = []
            for s in number:
                z = 1
                for c in s:
                    z = z * y[c] % n
                made.append(z.to_bytes(size, "big"))
            out += [made[i] for i in which]
        ids = np.repeat(np.array([q for q, _ in some], np.int64), m)
        arrays = [pa.array(ids), pa.array(np.full(len(ids), row, np.int32)), pa.array(np.tile(np.arange(m, dtype=np.int32), len(some))), pa.array(out, pa.binary())]
        yield pa.RecordBatch.from_arrays(arrays, ["query_id", "row", "bit", "z"])


def _squares(values, y, n, m, width, table, cache):
    acc = [1] * m
    for c, v in values:
        f, s = y[c], y[c] * y[c] % n
        for b in range(m):
            acc[b] = acc[b] * (f if v >> (m - 1 - b) & 1 else s) % n
    return acc


def _columns(values, m):
    """Per bit plane, the bit set of its columns."""
    sets = [0] * m
    for c, v in values:
        for b in _bits(v, m):
            sets[b] |= 1 << c
    return sets


def _blocks(values, y, n, m, width, table, cache):
    acc = []
    for s in _columns(values, m):
        z, at = 1, 0
        while s:
            part = s & ((1 << width) - 1)
            if part:
                tab = table.get(at)
                if tab is None:
                    tab = [1] * (1 << width)
                    for j in range(min(width, max(0, len(y) - at))):
                        for i in range(1 << j):
                            tab[i | 1 << j] = tab[i] * y[at + j] % n
                    table[at] = tab
                z = z * tab[part] % n
            s >>= width
            at += width
        acc.append(z)
    return acc


def _cached(values, y, n, m, width, table, cache):
    acc = []
    for s in _columns(values, m):
        known = table.get(s)
        if known is None:
            known, rest = 1, s
            while rest:
                low = rest & -rest
                known = known * y[low.bit_length() - 1] % n
                rest ^= low
            table[s] = known
            if len(table) > cache:
                table.popitem(last=False)
        acc.append(known)
    return acc


ROW = {"ones": _ones, "squares": _squares, "blocks": _blocks, "cached": _cached}


def product_tiled(matrix: DataFrame, request: DataFrame, n_mod: int, tile: int, m: int = 64) -> DataFrame:
    """For requests beyond the broadcast bound: request(query_id, col, y) meets the matrix tile by tile of ``tile``
    columns; partial products of a row are multiplied in a second, pre-aggregated step."""
    size = (n_mod.bit_length() + 7) // 8

    def part(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        values = sorted(zip(left.column("row").to_pylist(), left.column("col").to_pylist(), left.column("obj").to_pylist(), strict=True))
        by_query: dict[int, dict[int, int]] = {}
        for q, c, y in zip(*(right.column(x).to_pylist() for x in ("query_id", "col", "y")), strict=True):
            by_query.setdefault(q, {})[c] = int.from_bytes(y, "big")
        rows: dict[int, list] = {}
        for r, c, o in values:
            rows.setdefault(r, []).append((c, int.from_bytes(o, "big")))
        for q, y in by_query.items():
            for r, held in rows.items():
                out += [(q, r, b, z) for b, z in enumerate(_ones(held, y, n_mod, m, 0, None, 0))]
        return pa.Table.from_batches([_batch(out, size)]) if out else pa.Table.from_batches([], pa.schema([("query_id", pa.int64()), ("row", pa.int32()), ("bit", pa.int32()), ("z", pa.binary())]))

    tiles = matrix.withColumn("_tile", F.expr(f"col div {tile}"))
    blocks = F.expr("row div 1024")
    left = tiles.withColumn("_rows", blocks)
    keys = left.select(F.col("_tile").alias("_t"), F.col("_rows").alias("_r")).distinct()
    right = request.withColumn("_t", F.expr(f"col div {tile}")).join(keys, "_t").select("query_id", "col", "y", "_t", "_r")
    partial = left.groupBy("_tile", "_rows").cogroup(right.groupBy("_t", "_r")).applyInArrow(part, SCHEMA)
    return multiply(partial, n_mod)


def multiply(partial: DataFrame, n_mod: int) -> DataFrame:
    """Product of the partial replies of each (query_id, row, bit): rows sorted by key are folded as they stream by."""
    size = (n_mod.bit_length() + 7) // 8

    def fold(batches):
        def rows():
            key, z = None, 1
            for batch in batches:
                for q, r, b, x in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    if (q, r, b) != key:
                        if key is not None:
                            yield *key, z
                        key, z = (q, r, b), 1
                    z = z * int.from_bytes(x, "big") % n_mod
            if key is not None:
                yield *key, z

        yield from _emit(rows(), size)

    by = ["query_id", "row", "bit"]
    return partial.select(*by, "z").repartition(*by).sortWithinPartitions(*by).mapInArrow(fold, SCHEMA)


# --- toy moduli: built-in decimals only ------------------------------------------------------------


def modmul(a: Column, b: Column, n: int) -> Column:
    """Product modulo a toy n (below 2^60), as decimal."""
    return ((a.cast("decimal(38,0)") * b.cast("decimal(38,0)")) % F.lit(str(n)).cast("decimal(38,0)")).cast("decimal(38,0)")


def product_toy(planes: DataFrame, request: DataFrame, n_mod: int, variant: str = "ones") -> DataFrame:
    """z(row, bit) from planes(row, col, bit, v) and request(col, y decimal), with built-in functions only."""
    joined = planes.join(F.broadcast(request), "col")
    factor = F.when(F.col("v") == 1, F.col("y")).otherwise(modmul(F.col("y"), F.col("y"), n_mod) if variant == "squares" else F.lit(1).cast("decimal(38,0)"))
    folded = joined.groupBy("row", "bit").agg(F.collect_list(factor).alias("f"))
    return folded.select("row", "bit", F.aggregate("f", F.lit(1).cast("decimal(38,0)"), lambda s, x: modmul(s, x, n_mod)).cast("long").alias("z"))
