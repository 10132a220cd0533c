"""Shared plumbing: checkpoints, packed shuffles, rolling hashes, connected components."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MASK64 = (1 << 64) - 1


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def checkpoint(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder that the session names.

    Only where ``spark.checkpoint.dir`` is unset and all of Spark is one process, as in tests, a folder of our own is used.
    """
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and spark.sparkContext.getCheckpointDir() is None:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(os.path.join(tempfile.gettempdir(), f"privnn-ckpt-{os.getpid()}"))
    out = df.checkpoint(eager=True)
    trim_driver(spark)
    return out


@contextmanager
def stored(df: DataFrame):
    """``df`` as a table in the shared folder of checkpoints, for as long as the block lasts; what it gives must not be lazy."""
    spark = df.sparkSession
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        yield checkpoint(df)
        return
    path = f"{base.rstrip('/')}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    try:
        yield spark.read.parquet(path)
    finally:
        remove(spark, path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder that this library has written, wherever Spark's file system has it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


# --- hashing ---------------------------------------------------------------------------------


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64, elementwise on uint64."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _table(seed: int, n: int = 256) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))


class Powers:
    """Powers of an odd base modulo 2^64 and of its inverse, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base | 1, pow(base | 1, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            n = max(n, 1 << 19)
            for name, b in (("up", self.base), ("down", self.inverse)):
                a = np.full(n, b, np.uint64)
                a[0] = 1
                setattr(self, name, np.cumprod(a, dtype=np.uint64))
        return self.up, self.down


class Rolling:
    """Prefix sums of a polynomial hash; ``span`` hashes any run of items in constant time."""

    def __init__(self, base: int, seed: int):
        self.powers, self.bytes = Powers(base), _table(seed)

    def prefix(self, items: np.ndarray) -> np.ndarray:
        up, _ = self.powers.upto(len(items) + 1)
        out = np.zeros(len(items) + 1, np.uint64)
        np.cumsum((self.bytes[items] if items.dtype == np.uint8 else items) * up[: len(items)], out=out[1:])
        return out

    def grams(self, prefix: np.ndarray, n: int) -> np.ndarray:
        """Hash of every run of n items."""
        _, down = self.powers.upto(len(prefix))
        out = prefix[n:] - prefix[:-n]
        out *= down[: len(out)]
        return mix(out)

    def span(self, prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        _, down = self.powers.upto(len(prefix))
        return mix((prefix[end] - prefix[start]) * down[start])


# --- memory of workers ---

#: Caches that live as long as a Python worker; each is dropped when a task of another operator begins.
CACHES: list = []


def release() -> None:
    """Give back what earlier tasks of this worker left: caches, freed arrays, unused Arrow memory."""
    for clear in CACHES:
        clear()
    trim()


def lean(run, keep: bool = False):
    """``run`` (batches to batches) with the worker's memory given back before and after it.

    Workers idle between tasks keep what they do not give back, and several of them share an executor. With ``keep``
    the caches of the process stay for the next task.
    """

    def task(batches):
        if not keep:
            release()
        yield from run(batches)
        trim()

    return task


def trim() -> None:
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to trim
        pass


def trim_driver(spark: SparkSession) -> str | None:
    """Give back what plans and their compilation have left in the driver: freed memory of its Python and its JVM.

    A JVM's compilers and buffers free native memory in small pieces, which the C library keeps, plan after plan. Says
    what the JVM says, or nothing where it cannot do it.
    """
    trim()
    jvm, gateway = spark._jvm, spark.sparkContext._gateway

    def array(kind, *values):
        out = gateway.new_array(kind, len(values))
        for i, x in enumerate(values):
            out[i] = x
        return out

    try:  # by the interface, as the server's own class is not open to others
        of = jvm.java.lang.Class.forName
        kinds = array(jvm.java.lang.Class, *map(of, ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")))
        invoke = of("javax.management.MBeanServer").getMethod("invoke", kinds)
        name = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        return invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), array(jvm.java.lang.Object, name, "systemTrimNativeHeap", None, None))
    except Py4JError:  # another JVM, without this command
        return None


# --- text batches -----------------------------------------------------------------------------


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and the offsets of its rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def blocks(offsets: np.ndarray, limit: int):
    """Runs of whole rows of at most ``limit`` bytes each, or one longer row."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, hi
        lo = hi


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenation of arange(s, s + n) for each pair."""
    lengths = lengths.astype(np.int64)
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    out = np.arange(total, dtype=np.int64)
    out += np.repeat(starts.astype(np.int64) - (ends - lengths), lengths)
    return out


# --- packed shuffles ----------------------------------------------------------------------------


def pack(*arrays: np.ndarray) -> bytes:
    """Several arrays as one value: a header of counts and kinds, then the bytes."""
    head = [np.array([len(arrays)], np.int64).tobytes()]
    for a in arrays:
        head.append(a.dtype.str.ljust(8).encode() + np.array([len(a)], np.int64).tobytes())
    return b"".join(head + [np.ascontiguousarray(a).tobytes() for a in arrays])


def narrow(a: np.ndarray) -> np.ndarray:
    """Non-negative numbers in the narrowest kind that holds them."""
    return a.astype(np.min_scalar_type(int(a.max()) if len(a) else 0))


def unpack(blob: bytes) -> list[np.ndarray]:
    n = int(np.frombuffer(blob, np.int64, 1)[0])
    at, out = 8 + 16 * n, []
    for i in range(n):
        p = 8 + 16 * i
        dtype, length = np.dtype(blob[p : p + 8].decode().strip()), int(np.frombuffer(blob, np.int64, 1, p + 8)[0])
        out.append(np.frombuffer(blob, dtype, length, at))
        at += length * dtype.itemsize
    return out


def join_packed(blobs: list[bytes]) -> list[np.ndarray]:
    parts = [unpack(b) for b in blobs]
    return [np.concatenate(x) for x in zip(*parts, strict=True)]


def split_by(slot: np.ndarray, n: int):
    """Row numbers of each slot that has some, in their given order."""
    order = np.argsort(slot, kind="stable")
    bounds = np.searchsorted(slot[order], np.arange(n + 1))
    for k in range(n):
        if bounds[k] < bounds[k + 1]:
            yield k, order[bounds[k] : bounds[k + 1]]


def to_slices(packed: DataFrame, slices: int, col: str = "slice") -> DataFrame:
    """One partition for each slice number, and none for two; negative numbers are spread like others."""
    return packed.repartitionById(slices, F.pmod(F.col(col), F.lit(slices)).cast("int"))


def packed_batches(rows, names: list[str], types: list[pa.DataType], limit: int = 4 << 20):
    """Tuples of values as Arrow batches of about ``limit`` bytes, the last value being a blob."""
    part, size = [], 0
    for row in rows:
        part.append(row)
        size += len(row[-1])
        if size >= limit:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*part, strict=True), types, strict=True)], names)
            part, size = [], 0
    if part:
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*part, strict=True), types, strict=True)], names)


# --- runs of positions ---------------------------------------------------------------------------


def runs(doc: np.ndarray, pos: np.ndarray, count: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, start, length) of maximal runs of positions; input in any order, runs do not overlap."""
    count = np.ones(len(pos), np.int64) if count is None else count.astype(np.int64)
    order = np.lexsort((pos, doc))
    doc, pos, count = doc[order], pos[order].astype(np.int64), count[order]
    if not len(doc):
        return doc.astype(np.int64), pos.astype(np.int32), count.astype(np.int32)
    first = np.ones(len(doc), bool)
    first[1:] = (doc[1:] != doc[:-1]) | (pos[1:] != pos[:-1] + count[:-1])
    at = np.flatnonzero(first)
    return doc[at].astype(np.int64), pos[at].astype(np.int32), np.add.reduceat(count, at).astype(np.int32)


def doc_slot(doc: np.ndarray, n: int) -> np.ndarray:
    return (mix(doc.astype(np.int64).view(np.uint64)) % np.uint64(n)).astype(np.int64)


# --- connected components -------------------------------------------------------------------------


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each vertex of these edges with the least vertex of its component among them (vectorised hooking)."""
    ids, both = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = both[: len(a)], both[len(a) :]
    root = np.arange(len(ids))
    while True:
        low = np.minimum(root[x], root[y])
        before = root.copy()
        np.minimum.at(root, root[x], low)
        np.minimum.at(root, root[y], low)
        while True:
            up = root[root]
            if np.array_equal(up, root):
                break
            root = up
        if np.array_equal(before, root):
            break
    return ids, ids[root]


def _contract(batches):
    a, b = [], []
    for batch in batches:
        a.append(batch.column(0).to_numpy())
        b.append(batch.column(1).to_numpy())
        if sum(map(len, a)) > 4_000_000:
            v, r = forest(np.concatenate(a), np.concatenate(b))
            keep = v != r
            a, b = [v[keep]], [r[keep]]
    if a:
        v, r = forest(np.concatenate(a), np.concatenate(b))
        keep = v != r
        yield pa.RecordBatch.from_arrays([pa.array(v[keep], pa.int64()), pa.array(r[keep], pa.int64())], ["v", "r"])


def components(edges: DataFrame) -> DataFrame:
    """(v, component): least reachable vertex for every vertex of ``edges(v, r)``.

    Each task first contracts the edges it holds to a forest; then star contraction alternates over the large and the
    small neighbours of each vertex until every vertex points at the least of its component. All state stays in
    DataFrames; each round is checkpointed, and the driver sees one count a round.
    """
    edges = edges.select(F.col("v").cast("long"), F.col("r").cast("long")).where("v <> r")
    edges = checkpoint(edges.mapInArrow(lean(_contract, keep=True), "v long, r long").distinct())
    if edges.isEmpty():
        return edges.select("v", F.col("r").alias("component"))
    last = None
    while True:
        both = edges.unionByName(edges.select(F.col("r").alias("v"), F.col("v").alias("r")))
        least = both.groupBy("v").agg(F.min("r").alias("m")).select("v", F.least("v", "m").alias("m"))
        large = both.where("r > v").join(least, "v").select(F.col("r").alias("v"), F.col("m").alias("r"))
        large = checkpoint(large.where("v <> r").distinct())
        down = large.groupBy("v").agg(F.min("r").alias("m"))
        small = large.join(down, "v").select(F.col("r").alias("v"), F.col("m").alias("r"))
        small = small.unionByName(down.select("v", F.col("m").alias("r"))).where("v <> r").distinct()
        edges = checkpoint(small)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("v", "r").cast("decimal(38,0)"))).first()
        if tuple(now) == last:
            return edges.select("v", F.col("r").alias("component"))
        last = tuple(now)


def rebalanced(spark: SparkSession, total_bytes: int, each: int = 8 << 20) -> int:
    """Slices so that each holds what comes of about ``each`` bytes of text, however large the input is."""
    return max(partitions(spark), int(total_bytes // each) + 1)
