"""Near-duplicate embeddings by a forest of random-projection trees with overlapping splits.

Every tree halves the vectors along a random direction of its own for each level; a vector within ``margin`` of a split
goes to both sides. The split points are fitted on a bounded sample (SAMPLE vectors, lowest hashes first), the
directions come from a seed, and every vector is indexed. All pairs of a leaf are compared in double precision. A pair is
counted in the first leaf that it shares, which follows from the two vectors, so neither pairs, links nor lists of leaves
are shuffled: leaves give counts and a forest. A leaf that the sample shows to be large, as a dense cluster makes it, is
cut into blocks, and every two blocks meet in a task of their own.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import checkpoint, components, forest, lean, mix, partitions, read

TREES, LEAF, MARGIN, SAMPLE, CHUNK = 6, 128, 0.03, 20_000, 1024
MAX_DEPTH = 20  # 2^20 leaves a tree, 50 MB of split points; leaves of over 2^27 vectors grow, and are cut into blocks
BLOCK = 4096  # vectors of a block of a large leaf
SMALL = 128  # vectors of one length up to which all their pairs are compared


def _directions(trees: int, depth: int, dim: int, seed: int = 5) -> np.ndarray:
    d = np.random.default_rng(seed).standard_normal((trees, depth, dim))
    return d / np.linalg.norm(d, axis=2, keepdims=True)


def unit_rows(v: np.ndarray) -> np.ndarray:
    v = v / np.abs(v).max(axis=1, keepdims=True)
    return v / np.linalg.norm(v, axis=1, keepdims=True)


def _project(vectors: np.ndarray, direction: np.ndarray) -> np.ndarray:
    """Projections of rows, each summed alike whatever rows stand beside it."""
    return (vectors * direction).sum(axis=1)


def fit_forest(sample: np.ndarray, trees: int, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Directions (tree, level, dim) and split points (tree, node), nodes numbered as in a heap from 1.

    A node that no vector of the sample reaches is split at the median of the whole sample.
    """
    directions = _directions(trees, max(depth, 1), sample.shape[1] if sample.size else 1)
    cuts = np.zeros((trees, 1 << depth))
    for t in range(trees):
        node = np.ones(len(sample), np.int64)
        for level in range(depth):
            at = _project(sample, directions[t, level]) if len(sample) else np.zeros(0)
            order = np.lexsort((at, node))
            n, v = node[order], at[order]
            heads = np.flatnonzero(np.concatenate([[True], n[1:] != n[:-1]])) if len(n) else np.zeros(0, np.int64)
            middle = (heads + np.append(heads[1:], len(n))) // 2
            cuts[t, 1 << level : 2 << level] = np.median(at) if len(at) else 0.0
            cuts[t, n[heads]] = v[middle]
            node = node * 2 + (at >= cuts[t, node])
    return directions, cuts


def leaves(vectors: np.ndarray, directions: np.ndarray, cuts: np.ndarray, depth: int, margin: float):
    """(row, leaf) of every leaf that each vector falls in; leaves of all trees are numbered through."""
    rows, out = [], []
    for t in range(len(cuts)):
        row, node = np.arange(len(vectors)), np.ones(len(vectors), np.int64)
        for level in range(depth):
            at = _project(vectors, directions[t, level])[row] - cuts[t, node]
            left, right = at < margin, at >= -margin
            row, node = np.concatenate([row[left], row[right]]), np.concatenate([node[left] * 2, node[right] * 2 + 1])
        rows.append(row)
        out.append((t << depth) + node - (1 << depth))
    row, leaf = np.concatenate(rows), np.concatenate(out)
    order = np.lexsort((leaf, row))
    return row[order], leaf[order]


def _in_leaf(unit: np.ndarray, ids: np.ndarray, weight: np.ndarray, threshold: float, first=None, part: np.ndarray | None = None):
    """Links of each vector that are counted here, and edges of a forest of all links found.

    ``first(x, y)`` tells which pairs meet here first; without it all do. With ``part`` only pairs across the two parts
    are compared.
    """
    n = len(ids)
    count, left, right = np.zeros(n, np.int64), [], []
    for lo in range(0, n, CHUNK):
        for to in range(lo, n, CHUNK):
            near = unit[lo : lo + CHUNK] @ unit[to : to + CHUNK].T >= threshold
            if lo == to:
                near = np.triu(near, 1)
            x, y = np.nonzero(near)
            x, y = x + lo, y + to
            if part is not None:
                x, y = (z[part[x] != part[y]] for z in (x, y))
            if not len(x):
                continue
            left.append(ids[x])
            right.append(ids[y])
            if len(left) > 64:
                v, r = forest(np.concatenate(left), np.concatenate(right))
                left, right = [v], [r]
            for a in range(0, len(x), 1 << 16):
                p, q = x[a : a + (1 << 16)], y[a : a + (1 << 16)]
                new = first(p, q) if first else np.ones(len(p), bool)
                np.add.at(count, p[new], weight[q[new]])
                np.add.at(count, q[new], weight[p[new]])
    if left:
        v, r = forest(np.concatenate(left), np.concatenate(right))
        keep = v != r
        return count, v[keep], r[keep]
    return count, ids[:0], ids[:0]


def embedding_links(vectors: DataFrame, threshold: float = 0.9, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, leaf: int = LEAF, margin: float = MARGIN) -> DataFrame:
    """id, n_links, component_id and kept for every vector.

    Null, empty and zero vectors and vectors with null or non-finite components link with nothing; vectors link only within
    their length, of any length. Equal vectors are collapsed first and counted as links of each
    other. Null ids are returned with no links and a null component; repeated rows are rows. Other columns,
    whatever their names, are not read. An empty table gives an empty result.
    """
    spark = vectors.sparkSession
    kind = "<f4" if isinstance(getattr(vectors.schema[vector_col].dataType, "elementType", None), T.FloatType) else "<f8"
    good = F.coalesce(F.forall(vector_col, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(vector_col, lambda x: x != 0), F.lit(False)) & F.col(id_col).isNotNull()
    base = vectors.select(F.col(id_col).cast("long").alias("_id"), F.when(good, F.transform(vector_col, lambda x: x.cast("double") + F.lit(0.0))).alias("_v"))
    classes = checkpoint(base.where("_v is not null").groupBy("_v").agg(F.min("_id").alias("id"), F.count(F.lit(1)).alias("n")).select("id", "n", F.col("_v").alias("v")))
    found = spark.createDataFrame([], "v long, component long")
    degree = spark.createDataFrame([], "id long, links long")
    # lengths of few vectors are compared whole in one job, however many lengths there are
    sizes = checkpoint(classes.groupBy(F.size("v").alias("_dim")).count())
    few = sizes.where(F.col("count") <= SMALL).select("_dim")
    rest = classes.withColumn("_dim", F.size("v")).join(few, "_dim", "left_semi")
    edges, counts = _whole(rest, threshold)
    found, degree = found.unionByName(components(edges)), degree.unionByName(counts)
    for (dim,) in sizes.where(F.col("count") > SMALL).select("_dim").toLocalIterator():
        edges, counts = _links(classes.where(F.size("v") == dim), dim, threshold, trees, leaf, margin, kind)
        found, degree = found.unionByName(components(edges)), degree.unionByName(counts)
    named = classes.join(degree, "id", "left").join(found.withColumnRenamed("v", "id"), "id", "left")
    named = named.select(F.col("v").alias("_v"), (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("_links"), F.coalesce("component", "id").alias("_component"))
    out = base.join(named, "_v", "left")
    component = F.coalesce("_component", "_id")
    return out.select(F.col("_id").alias(id_col), F.coalesce("_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("_id"), F.lit(False)).alias("kept"))


def _whole(classes: DataFrame, threshold: float):
    """Edges and counts of links of all pairs of vectors of the same length ``_dim``."""

    def compare(group: pa.Table) -> pa.Table:
        ids, weight = group.column("id").to_numpy(), group.column("n").to_numpy()
        order = np.argsort(ids)
        unit = unit_rows(group.column("v").combine_chunks().flatten().to_numpy().reshape(len(ids), -1))[order]
        count, a, b = _in_leaf(unit, ids[order], weight[order], threshold)
        some = count > 0
        mine = ids[order][some]
        return pa.table([pa.array(np.concatenate([mine, a])), pa.array(np.concatenate([mine, b])), pa.array(np.concatenate([count[some], np.zeros(len(a), np.int64)]))], names=["v", "r", "links"])

    return _edges(classes.groupBy("_dim").applyInArrow(compare, "v long, r long, links long"))


def _edges(rows: DataFrame):
    found = checkpoint(rows)
    return found.where("v <> r").select("v", "r"), found.where("links > 0").groupBy(F.col("v").alias("id")).agg(F.sum("links").alias("links"))


def _links(classes: DataFrame, dim: int, threshold: float, trees: int, leaf: int, margin: float, kind: str):
    spark, width = classes.sparkSession, partitions(classes.sparkSession)
    total = classes.count()
    depth = int(min(MAX_DEPTH, max(0, np.ceil(np.log2(max(1, total) / leaf)))))
    sample = classes.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).select("v").toArrow().column(0)
    sample = unit_rows(sample.combine_chunks().flatten().to_numpy().reshape(-1, dim))
    directions, cuts = fit_forest(sample, trees, depth)
    seen, members = np.unique(leaves(sample, directions, cuts, depth, margin)[1], return_counts=True)
    blocks = -(-members * total // max(1, len(sample) * BLOCK))
    large = blocks > 1
    shared = spark.sparkContext.broadcast((directions, cuts, seen[large], blocks[large]))

    def parts_of(leaf: np.ndarray) -> np.ndarray:
        large, blocks = shared.value[2:]
        if not len(large):
            return np.ones(len(leaf), np.int64)
        at = np.minimum(np.searchsorted(large, leaf), len(large) - 1)
        return np.where(large[at] == leaf, blocks[at], 1)

    def part_of(ids: np.ndarray, parts: np.ndarray) -> np.ndarray:
        return (mix(ids.astype(np.int64).view(np.uint64)) % parts.astype(np.uint64)).astype(np.int64)

    def place(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                ids, n = (batch.column(i).slice(lo, 1024) for i in (0, 1))
                v = batch.column(2).slice(lo, 1024).flatten().to_numpy().reshape(-1, dim)
                row, at = leaves(unit_rows(v), *shared.value[:2], depth, margin)
                # a vector in a leaf of several blocks meets each of them
                parts = parts_of(at)
                own = part_of(ids.to_numpy()[row], parts)
                copy = np.repeat(np.arange(len(row)), parts)
                other = np.arange(len(copy)) - np.repeat(np.cumsum(parts) - parts, parts)
                a, b = np.minimum(own[copy], other), np.maximum(own[copy], other)
                pick = pa.array(row[copy])
                raw = pa.array([x.tobytes() for x in v.astype(kind)], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(at[copy]), pa.array(a), pa.array(b), ids.take(pick), n.take(pick), raw.take(pick)], ["leaf", "a", "b", "id", "n", "raw"])

    def compare(group: pa.Table) -> pa.Table:
        here, a, b = (group.column(c)[0].as_py() for c in ("leaf", "a", "b"))
        ids, weight = group.column("id").to_numpy(), group.column("n").to_numpy()
        order = np.argsort(ids)
        ids, weight = ids[order], weight[order]
        unit = unit_rows(np.frombuffer(b"".join(group.column("raw").to_pylist()), kind).reshape(-1, dim).astype(np.float64))[order]

        def first(x, y):
            """Pairs that no leaf of a lower number has seen."""
            some, where = np.unique(np.concatenate([x, y]), return_inverse=True)
            row, at = leaves(unit[some], *shared.value[:2], depth, margin)
            row, at = row[at < here], at[at < here]
            known, at = np.unique(at, return_inverse=True)
            early = np.zeros((len(some), (len(known) + 63) // 64 * 8), np.uint8)
            np.bitwise_or.at(early, (row, at >> 3), (1 << (at & 7)).astype(np.uint8))
            early = early.view(np.uint64)
            return ~(early[where[: len(x)]] & early[where[len(x) :]]).any(axis=1)

        part = part_of(ids, parts_of(np.full(len(ids), here))) if a != b else None
        count, v, r = _in_leaf(unit, ids, weight, threshold, first, part)
        some = count > 0
        mine = ids[some]
        return pa.table([pa.array(np.concatenate([mine, v])), pa.array(np.concatenate([mine, r])), pa.array(np.concatenate([count[some], np.zeros(len(v), np.int64)]))], names=["v", "r", "links"])

    placed = classes.select("id", "n", "v").repartition(width, "id").mapInArrow(lean(place), "leaf long, a long, b long, id long, n long, raw binary")
    return _edges(placed.groupBy("leaf", "a", "b").applyInArrow(compare, "v long, r long, links long"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_links(read(spark, sf_dir, "embeddings"))
