"""Bucket indexes: at most ceil(sqrt n) buckets of at most ceil(sqrt n) POIs each, by Hilbert runs, kd or R-tree splits."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import codec, hilbert
from .ranking import dense_rank_global, reliable

LOCAL_ROWS = 1_000_000  # rows of a node from which its cut is found by distributed ranks and extents
BLOCK_ROWS = 65_536


@dataclass
class BucketIndex:
    """``root`` is what the server gives out in clear; ``matrix`` is row, col, poi_id, qx, qy."""

    kind: str
    n: int
    t: int
    root: DataFrame
    matrix: DataFrame

    def objects(self) -> DataFrame:
        """row, col, obj: the server's view, dummies left out since a zero record never multiplies."""
        return self.matrix.select("row", "col", codec.encode(F.col("qx"), F.col("qy")).alias("obj"))


def side_of(n: int) -> int:
    return math.isqrt(max(0, n - 1)) + 1 if n else 0


def with_key(pois: DataFrame, order: int = hilbert.ORDER) -> DataFrame:
    return pois.withColumn("hkey", hilbert.key(F.col("qx"), F.col("qy"), order))


def ordered(pois: DataFrame, order: int = hilbert.ORDER) -> DataFrame:
    """POIs with ``hkey`` and their dense ``rank`` along the curve; equal keys by poi_id."""
    return dense_rank_global(with_key(pois, order), ["hkey", "poi_id"])


def build_hilbert(pois: DataFrame, order: int = hilbert.ORDER) -> BucketIndex:
    """Leaves are runs of ceil(sqrt n) POIs along the curve; the root holds the largest key of each leaf."""
    ranked = ordered(pois, order)
    n = ranked.count()
    t = max(1, side_of(n))
    matrix = ranked.select(F.expr(f"cast(rank % {t} as int)").alias("row"), F.expr(f"cast(rank div {t} as int)").alias("col"), "poi_id", "qx", "qy", "hkey")
    root = matrix.groupBy(F.col("col").alias("bucket")).agg(F.max("hkey").alias("hi_key"))
    return BucketIndex("hilbert", n, t, root, matrix.drop("hkey"))


# --- splits that depend on sizes only -----------------------------------------------------------


def feasible(n: int, left: int, cap: int, g: int) -> bool:
    """Whether both sides still fit in g buckets of cap together."""
    return 0 < left < n and -(-left // cap) + -(-(n - left) // cap) <= g


def balanced_cut(n: int, cap: int, g: int) -> int:
    """The feasible cut nearest to the middle; of two equally near the one with the smaller left part."""
    half = n // 2
    for d in range(n):
        for left in (half - d, n - (half - d)) if n % 2 else (half - d, half + d):
            if feasible(n, left, cap, g):
                return left
    raise ValueError("no feasible cut")


def plan_cuts(n: int, cap: int, g: int) -> list[tuple[int, int, int, int, int, int]]:
    """(node, depth, lo, hi, cut, buckets) of the whole tree in ranks; leaves have cut -1. At most 2 sqrt(n) nodes."""
    out, todo = [], [(1, 0, 0, n, g)]
    while todo:
        node, depth, lo, hi, b = todo.pop(0)
        size = hi - lo
        if size <= cap:
            out.append((node, depth, lo, hi, -1, 1))
            continue
        left = balanced_cut(size, cap, b)
        need = -(-left // cap)
        out.append((node, depth, lo, hi, lo + left, b))
        todo += [(2 * node, depth + 1, lo, lo + left, need), (2 * node + 1, depth + 1, lo + left, hi, b - need)]
    return out


def _split_kd(points: np.ndarray, cap: int, g: int):
    """Leaves of points (id, x, y) and their half-open rectangles, as (index array, xlo, ylo, xhi, yhi)."""
    todo = [(np.arange(len(points)), g, -1, -1, 1 << 31, 1 << 31)]
    while todo:
        at, b, xlo, ylo, xhi, yhi = todo.pop()
        if len(at) <= cap:
            yield at, xlo, ylo, xhi, yhi
            continue
        p = points[at]
        axis = 1 if np.ptp(p[:, 1]) >= np.ptp(p[:, 2]) else 2
        at = at[np.lexsort((p[:, 0], p[:, axis]))]
        left = balanced_cut(len(at), cap, b)
        need, line = -(-left // cap), int(points[at[left], axis])
        if axis == 1:
            boxes = (xlo, ylo, line, yhi), (line, ylo, xhi, yhi)
        else:
            boxes = (xlo, ylo, xhi, line), (xlo, line, xhi, yhi)
        todo += [(at[left:], b - need, *boxes[1]), (at[:left], need, *boxes[0])]


def _split_rtree(points: np.ndarray, cap: int, g: int, quality: str, balance: float):
    todo = [(np.arange(len(points)), g)]
    while todo:
        at, b = todo.pop()
        if len(at) <= cap:
            p = points[at]
            yield at, int(p[:, 1].min()), int(p[:, 2].min()), int(p[:, 1].max()), int(p[:, 2].max())
            continue
        n, best = len(at), None
        left = np.arange(1, n)
        ok = (-(-left // cap) + -(-(n - left) // cap) <= b) & (np.minimum(left, n - left) >= balance * n)
        if not ok.any():
            ok = -(-left // cap) + -(-(n - left) // cap) <= b
        for axis in (1, 2):
            order = at[np.lexsort((points[at, 0], points[at, axis]))]
            p = points[order]
            score = np.zeros(n - 1)
            for side, q in ((0, p), (1, p[::-1])):
                w, h = (np.maximum.accumulate(q[:, a]) - np.minimum.accumulate(q[:, a]) for a in (1, 2))
                s = w.astype(float) * h if quality == "area" else (w + h).astype(float)
                score += s[:-1] if side == 0 else s[:-1][::-1]
            score = np.where(ok, score, np.inf)
            i = int(np.argmin(score))
            if best is None or score[i] < best[0]:
                best = (score[i], order, i + 1)
        _, order, cut = best
        need = -(-cut // cap)
        todo += [(order[cut:], b - need), (order[:cut], need)]


def _build(pois: DataFrame, kind: str, split, advance) -> BucketIndex:
    """Cut level by level with ``advance`` while nodes exceed LOCAL_ROWS; then each node finishes in one task."""
    n = pois.count()
    t = max(1, side_of(n))
    nodes, level = pois.withColumn("_node", F.lit(1).cast("long")), {1: (n, t, -1, -1, 1 << 31, 1 << 31)}
    while any(v[0] > LOCAL_ROWS for v in level.values()):
        nodes, level = advance(nodes, level, t)
    sizes = {k: (v[1], *v[2:]) for k, v in level.items()}

    def finish(part: pd.DataFrame) -> pd.DataFrame:
        node = int(part["_node"].iloc[0])
        g, xlo, ylo, xhi, yhi = sizes[node]
        points = part[["poi_id", "qx", "qy"]].sort_values("poi_id").to_numpy()
        out = []
        for number, (at, *box) in enumerate(split(points, t, g)):
            if kind == "kd":
                box = [max(box[0], xlo), max(box[1], ylo), min(box[2], xhi), min(box[3], yhi)]
            p = points[at]
            order = np.argsort(p[:, 0])
            out.append(pd.DataFrame({"_node": node, "_leaf": number, "row": np.arange(len(p), dtype=np.int32), "poi_id": p[order, 0], "qx": p[order, 1], "qy": p[order, 2], "xlo": box[0], "ylo": box[1], "xhi": box[2], "yhi": box[3]}))
        return pd.concat(out)

    cells = reliable(nodes.groupBy("_node").applyInPandas(finish, "_node long, _leaf long, row int, poi_id long, qx long, qy long, xlo long, ylo long, xhi long, yhi long"))
    leaves = dense_rank_global(cells.where("row = 0").select("_node", "_leaf", "xlo", "ylo", "xhi", "yhi"), ["_node", "_leaf"], "bucket").withColumn("bucket", F.col("bucket").cast("int"))
    matrix = cells.select("_node", "_leaf", "row", "poi_id", "qx", "qy").join(F.broadcast(leaves.select("_node", "_leaf", "bucket")), ["_node", "_leaf"]).select("row", F.col("bucket").alias("col"), "poi_id", "qx", "qy")
    return BucketIndex(kind, n, t, leaves.select("bucket", "xlo", "ylo", "xhi", "yhi"), matrix)


def _level(nodes: DataFrame, level: dict, cap: int):
    """One kd level for the nodes that are too large for a task: rank inside nodes along the longer axis, cut by size."""
    spark = nodes.sparkSession
    ends = {r["_node"]: r for r in nodes.groupBy("_node").agg(F.min("qx").alias("a"), F.max("qx").alias("b"), F.min("qy").alias("c"), F.max("qy").alias("d")).collect()}
    rows, new = [], {}
    for k, (n, g, *box) in level.items():
        if n <= LOCAL_ROWS:
            rows.append((k, "", -1, 0))
            new[k] = (n, g, *box)
            continue
        axis = "qx" if ends[k]["b"] - ends[k]["a"] >= ends[k]["d"] - ends[k]["c"] else "qy"
        left = balanced_cut(n, cap, g)
        rows.append((k, axis, left, -(-left // cap)))
    plan = spark.createDataFrame(rows, "_node long, _axis string, _left long, _need long")
    keyed = nodes.join(F.broadcast(plan), "_node").withColumn("_k", F.when(F.col("_axis") == "qx", F.col("qx")).when(F.col("_axis") == "qy", F.col("qy")).otherwise(0))
    ranked = reliable(dense_rank_global(keyed, ["_node", "_k", "poi_id"], "_rank"))
    starts = ranked.groupBy("_node").agg(F.min("_rank").alias("_start"))
    side = ranked.join(F.broadcast(starts), "_node").withColumn("_right", (F.col("_left") >= 0) & (F.col("_rank") - F.col("_start") >= F.col("_left")))
    lines = {r["_node"]: r["line"] for r in side.where("_right").groupBy("_node").agg(F.min("_k").alias("line")).collect()}
    for k, axis, left, need in rows:
        if left >= 0:
            n, g, xlo, ylo, xhi, yhi = level[k]
            line = lines[k]
            a, b = (((xlo, ylo, line, yhi), (line, ylo, xhi, yhi)) if axis == "qx" else ((xlo, ylo, xhi, line), (xlo, line, xhi, yhi)))
            new[2 * k], new[2 * k + 1] = (left, need, *a), (n - left, g - need, *b)
    out = side.withColumn("_node", F.when(F.col("_left") < 0, F.col("_node")).otherwise(F.col("_node") * 2 + F.col("_right").cast("long")))
    return reliable(out.select("poi_id", "qx", "qy", "_node")), new


def _extents(ranked: DataFrame) -> DataFrame:
    """Rows (_node, _pos, qx, qy, ..) with the extents of all rows up to each of its node, and of all after it.

    Blocks of rows meet in one window each; what lies in the blocks before and after comes from one row a block.
    """
    ends = [(f, c, f"{c}{k}") for c in ("qx", "qy") for f, k in ((F.min, "0"), (F.max, "1"))]
    blocked = ranked.withColumn("_block", F.expr(f"_pos div {BLOCK_ROWS}"))
    per = blocked.groupBy("_node", "_block").agg(*[f(c).alias(name) for f, c, name in ends])
    along = Window.partitionBy("_node").orderBy("_block")
    before, after = along.rowsBetween(Window.unboundedPreceding, -1), along.rowsBetween(1, Window.unboundedFollowing)
    per = per.select("_node", "_block", *[f(name).over(w).alias(f"{side}_{name}") for w, side in ((before, "b"), (after, "a")) for f, _, name in ends])
    inside = Window.partitionBy("_node", "_block").orderBy("_pos")
    upto, beyond = inside.rowsBetween(Window.unboundedPreceding, 0), inside.rowsBetween(1, Window.unboundedFollowing)
    rows = blocked.join(per, ["_node", "_block"])
    both = lambda f, x, y: (F.least if f is F.min else F.greatest)(x, y)
    return rows.select(*blocked.columns, *[both(f, f(c).over(w), F.col(f"{side}_{name}")).alias(f"{out}_{name}") for w, side, out in ((upto, "b", "l"), (beyond, "a", "r")) for f, c, name in ends])


def _level_rtree(nodes: DataFrame, level: dict, cap: int, quality: str, balance: float):
    """One level of the R-tree for nodes too large for a task: every cut along both axes is scored by running extents.

    Nodes are numbered anew in their order from left to right, so numbers stay small however deep the tree is.
    """
    spark = nodes.sparkSession
    large = [k for k, v in level.items() if v[0] > LOCAL_ROWS]
    sizes = spark.createDataFrame([(k, level[k][0], level[k][1]) for k in large], "_node long, _n long, _g long")
    big, dealt = nodes.join(F.broadcast(sizes), "_node"), None
    for axis in ("qx", "qy"):
        ranked = dense_rank_global(big, ["_node", axis, "poi_id"], "_rank")
        start = ranked.groupBy("_node").agg(F.min("_rank").alias("_start"))
        part = ranked.join(F.broadcast(start), "_node").withColumn("_pos", F.col("_rank") - F.col("_start")).drop("_rank", "_start").withColumn("_axis", F.lit(1 if axis == "qx" else 2))
        dealt = part if dealt is None else dealt.unionByName(part)
    dealt = reliable(dealt)
    score = []
    for axis in (1, 2):
        e = _extents(dealt.where(F.col("_axis") == axis))
        w, h = ([F.col(f"{side}_{c}1") - F.col(f"{side}_{c}0") for side in "lr"] for c in ("qx", "qy"))
        cost = sum((w[i].cast("double") * h[i] if quality == "area" else (w[i] + h[i]).cast("double")) for i in (0, 1))
        left = F.col("_pos") + 1
        fits = F.expr(f"(_pos + {cap}) div {cap} + (_n - _pos - 1 + {cap - 1}) div {cap} <= _g")
        bad = F.when(~fits, 2).when(F.least(left, F.col("_n") - left) < balance * F.col("_n"), 1).otherwise(0)
        score.append(e.where("_pos < _n - 1").select("_node", F.struct(bad.alias("bad"), cost.alias("s"), F.lit(axis).alias("axis"), left.alias("left")).alias("o")))
    best = {r["_node"]: r["o"] for r in score[0].unionByName(score[1]).groupBy("_node").agg(F.min("o").alias("o")).collect()}
    names, new = [], {}
    for k in sorted(level):
        n, g, *box = level[k]
        if k not in best:
            names.append((k, 0, 0, len(new) + 1, 0))
            new[len(new) + 1] = (n, g, *box)
            continue
        left = best[k]["left"]
        need = -(-left // cap)
        a = len(new) + 1
        names.append((k, best[k]["axis"], left, a, a + 1))
        new |= {a: (left, need, *box), a + 1: (n - left, g - need, *box)}
    plan = F.broadcast(spark.createDataFrame(names, "_node long, _axis int, _left long, _a long, _b long"))
    split = dealt.join(plan, ["_node", "_axis"]).select("poi_id", "qx", "qy", F.when(F.col("_pos") < F.col("_left"), F.col("_a")).otherwise(F.col("_b")).alias("_node"))
    rest = nodes.join(plan.where("_axis = 0"), "_node").select("poi_id", "qx", "qy", F.col("_a").alias("_node"))
    return reliable(split.unionByName(rest)), new


def build_kd(pois: DataFrame) -> BucketIndex:
    """Leaves of a kd-tree whose cuts keep the bucket bounds; the root holds rectangles that tile the plane."""
    return _build(pois, "kd", lambda p, cap, g: _split_kd(p, cap, g), _level)


def build_rtree(pois: DataFrame, quality: str = "perimeter", balance: float = 0.0) -> BucketIndex:
    """Leaves by trying every cut on both axes and taking the feasible one of least total perimeter or area."""
    if quality not in ("perimeter", "area"):
        raise ValueError(quality)
    return _build(pois, "rtree", lambda p, cap, g: _split_rtree(p, cap, g, quality, balance), lambda nodes, level, cap: _level_rtree(nodes, level, cap, quality, balance))


def from_partition(pois: DataFrame, bucket_col: str) -> BucketIndex:
    """Any partitioning with at most ceil(sqrt n) buckets of at most ceil(sqrt n) POIs; refuses others."""
    sizes = pois.groupBy(bucket_col).agg(F.count(F.lit(1)).alias("c")).agg(F.sum("c"), F.max("c"), F.count(F.lit(1))).first()
    n, most, buckets = int(sizes[0] or 0), int(sizes[1] or 0), int(sizes[2])
    t = side_of(n)
    if most > t or buckets > t:
        raise ValueError(f"{buckets} buckets of up to {most} POIs; at most {t} of {t} are allowed")
    names = dense_rank_global(pois.select(bucket_col).distinct(), [bucket_col], "col").withColumn("col", F.col("col").cast("int"))
    placed = pois.join(F.broadcast(names), bucket_col)
    matrix = placed.withColumn("row", (F.row_number().over(Window.partitionBy("col").orderBy("poi_id")) - 1).cast("int")).select("row", "col", "poi_id", "qx", "qy")
    root = matrix.groupBy(F.col("col").alias("bucket")).agg(F.min("qx").alias("xlo"), F.min("qy").alias("ylo"), F.max("qx").alias("xhi"), F.max("qy").alias("yhi"))
    return BucketIndex("any", n, t, root, matrix)
