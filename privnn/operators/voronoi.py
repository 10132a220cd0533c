"""Voronoi owners of boxes: which POIs can be the nearest of some point inside a box. No global diagram is built."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import cell_expr
from ..sources.poi import SIDE
from .ranking import reliable


def sites(pois: DataFrame) -> DataFrame:
    """(site_id, qx, qy, n): coincident POIs as one site, named by its lowest poi_id."""
    return pois.groupBy("qx", "qy").agg(F.min("poi_id").alias("site_id"), F.count(F.lit(1)).alias("n"))


def max_coincident(pois: DataFrame) -> DataFrame:
    """The most POIs at one place: no grid, however fine, has a fullest cell below it."""
    return sites(pois).agg(F.max("n").cast("long").alias("most"))


def grid_boxes(spark, g: int) -> DataFrame:
    """(cell_row, cell_col, xlo, ylo, xhi, yhi) of all cells; rows follow y, columns x; doubles."""
    w = SIDE / g
    one = spark.range(g * g).select((F.col("id") % g).cast("int").alias("cell_row"), F.expr(f"cast(id div {g} as int)").alias("cell_col"))
    edge = lambda c, k: (F.lit(1.0) + (F.col(c) + k) * w)
    return one.select("cell_row", "cell_col", edge("cell_col", 0).alias("xlo"), edge("cell_row", 0).alias("ylo"), edge("cell_col", 1).alias("xhi"), edge("cell_row", 1).alias("yhi"))


def _levels(g: int) -> int:
    return max(0, math.ceil(math.log2(max(1, g))))


def cell_bounds(boxes: DataFrame, places: DataFrame, g: int, key: list[str]) -> DataFrame:
    """``boxes`` with centre (ox, oy), half diagonal ``half`` and ``bound``, an upper bound on the distance from the centre
    to its nearest site: the farthest corner of the smallest non-empty ancestor of the centre's cell."""
    top = _levels(g)
    cells = places.select(F.expr(cell_expr("qx", str(g))).alias("cx"), F.expr(cell_expr("qy", str(g))).alias("cy")).distinct()
    level = F.explode(F.sequence(F.lit(0), F.lit(top))).alias("l")
    full = cells.select("cx", "cy", level).select("l", F.call_function("shiftright", "cx", "l").alias("bx"), F.call_function("shiftright", "cy", "l").alias("by")).distinct()
    box = boxes.withColumn("ox", (F.col("xlo") + F.col("xhi")) / 2).withColumn("oy", (F.col("ylo") + F.col("yhi")) / 2)
    box = box.withColumn("half", F.sqrt(F.pow(F.col("xhi") - F.col("xlo"), 2) + F.pow(F.col("yhi") - F.col("ylo"), 2)) / 2)
    at = lambda c: F.least(F.lit(g - 1), F.greatest(F.lit(0), F.floor((F.col(c) - 1) * g / SIDE).cast("int")))
    each = box.withColumn("_cx", at("ox")).withColumn("_cy", at("oy")).select("*", level)
    each = each.withColumn("bx", F.call_function("shiftright", "_cx", "l")).withColumn("by", F.call_function("shiftright", "_cy", "l")).join(full, ["l", "bx", "by"])
    least = each.groupBy(*box.columns, "_cx", "_cy").agg(F.min("l").alias("l"))
    w = SIDE / g
    step = F.pow(F.lit(2.0), F.col("l"))
    far = lambda o, c: F.greatest(F.abs(F.col(o) - 1 - F.floor(F.col(c) / step) * step * w), F.abs(F.col(o) - 1 - (F.floor(F.col(c) / step) + 1) * step * w))
    return least.withColumn("bound", F.sqrt(F.pow(far("ox", "_cx"), 2) + F.pow(far("oy", "_cy"), 2))).drop("_cx", "_cy", "l")


def candidates(boxes: DataFrame, places: DataFrame, key: list[str], g: int) -> DataFrame:
    """Boxes with the sites that may own a part of them: those within bound + 2 half diagonals of the centre.

    Sites are binned at the levels in use, boxes at a level whose cells are at least as wide as their radius, so a box
    meets at most 16 bins and the join is an equi-join. The bound is then replaced by the true nearest distance.
    """
    top, w = _levels(g), SIDE / g
    bounded = cell_bounds(boxes, places, g, key).withColumn("r", (F.col("bound") + 2 * F.col("half")) * (1 + 1e-9) + 2)
    bounded = bounded.withColumn("l", F.least(F.lit(top), F.greatest(F.lit(0), F.ceil(F.log2(F.col("r") / w)).cast("int"))))
    levels = [r["l"] for r in bounded.select("l").distinct().collect()]
    size = w * F.pow(F.lit(2.0), F.col("l"))
    last = F.floor((g - 1) / F.pow(F.lit(2.0), F.col("l"))).cast("int")
    span = lambda o: F.explode(F.sequence(F.greatest(F.lit(0), F.least(last, F.floor((F.col(o) - 1 - F.col("r")) / size).cast("int"))), F.greatest(F.lit(0), F.least(last, F.floor((F.col(o) - 1 + F.col("r")) / size).cast("int")))))
    left = bounded.withColumn("bx", span("ox")).withColumn("by", span("oy"))
    binned = places.select("site_id", "qx", "qy", F.expr(cell_expr("qx", str(g))).alias("cx"), F.expr(cell_expr("qy", str(g))).alias("cy"), F.explode(F.array(*map(F.lit, levels or [0]))).alias("l"))
    binned = binned.withColumn("bx", F.call_function("shiftright", "cx", "l")).withColumn("by", F.call_function("shiftright", "cy", "l")).drop("cx", "cy")
    d = F.sqrt(F.pow(F.col("qx") - F.col("ox"), 2) + F.pow(F.col("qy") - F.col("oy"), 2))
    pairs = left.join(binned, ["l", "bx", "by"]).withColumn("d", d).where("d <= r").drop("l", "bx", "by")
    tight = pairs.groupBy(*key).agg(F.min("d").alias("_near"))
    return pairs.join(tight, key).where("d <= (_near + 2 * half) * (1 + 1e-9) + 2").select(*key, "xlo", "ylo", "xhi", "yhi", "site_id", "qx", "qy")


def _envelope(p: np.ndarray, c: np.ndarray, lo: float, hi: float) -> tuple[np.ndarray, np.ndarray]:
    """(numbers, from where) of the lines c - 2 p t that are lowest somewhere in lo..hi, in the order of t."""
    order = np.lexsort((c, p))
    order = order[np.r_[True, np.diff(p[order]) > 0]]
    kept, since = [], []
    for i in order.tolist():
        at = lo
        while kept:
            j = kept[-1]
            at = (c[i] - c[j]) / (2 * (p[i] - p[j]))
            if at > since[-1]:
                break
            kept.pop()
            since.pop()
            at = lo
        if at < hi or not kept:
            kept.append(i)
            since.append(max(lo, at))
    return np.array(kept), np.array(since)


def _gaps(p, c, env_p, env_c, since, hi: float) -> tuple[np.ndarray, np.ndarray]:
    """(least distance of each line above the envelope in lo..hi, where): a line less a concave curve is least where the slopes cross."""
    k = np.minimum(np.searchsorted(env_p, p, "left"), len(env_p) - 1)
    best, where = np.full(len(p), np.inf), np.zeros(len(p))
    ends = np.r_[since, hi]
    for at in (ends[k], ends[k + 1]):
        gap = (c - env_c[k]) - 2 * (p - env_p[k]) * at
        less = gap < best
        best, where = np.where(less, gap, best), np.where(less, at, where)
    return best, where


def _on_edge(p: np.ndarray, q: np.ndarray, lo: float, hi: float, slack: float) -> tuple[np.ndarray, np.ndarray]:
    """(numbers, place): sites (p along, q across) that are nearest, within the slack, somewhere on the edge lo..hi, q = 0.

    Less the square of the place, squared distances are lines, so nearest sites are their lower envelope. The envelope of
    the site next to the edge in each of about root n strips lies above the true one; what stays above it goes at once.
    """
    c, n = p * p + q * q, len(p)
    all_ = np.arange(n)
    if n > 64:
        strip = np.clip(((p - lo) / max(hi - lo, 1e-9) * math.isqrt(n)).astype(np.int64), -1, math.isqrt(n))
        order = np.lexsort((np.abs(q), strip))
        first = order[np.r_[True, np.diff(strip[order]) > 0]]
        env, since = _envelope(p[first], c[first], lo, hi)
        least, _ = _gaps(p, c, p[first][env], c[first][env], since, hi)
        all_ = np.flatnonzero((least <= slack) | np.isin(all_, first))
    env, since = _envelope(p[all_], c[all_], lo, hi)
    env = all_[env]
    gap, at = _gaps(p[all_], c[all_], p[env], c[env], since, hi)
    near = gap <= slack
    return all_[near], at[near]


def _pieces(x: np.ndarray, y: np.ndarray, box: tuple[float, float, float, float]):
    """(site number, witness x, witness y) of each site whose cell meets the box; sites at the boundary are kept.

    A site in the box owns its own place. The cell of one outside is convex and holds its site, so if it meets the box it
    meets an edge: edges are lines, on which the owners are a lower envelope, n log n whatever the number of sites. A
    little slack is given, so rounding can only add an owner and never lose one.
    """
    cx, cy = (box[0] + box[2]) / 2, (box[1] + box[3]) / 2
    hx, hy = (box[2] - box[0]) / 2, (box[3] - box[1]) / 2
    x, y = x - cx, y - cy
    slack = 1e-9 * (hx * hx + hy * hy) + 1e-6
    wx, wy, held = x.copy(), y.copy(), (np.abs(x) <= hx) & (np.abs(y) <= hy)
    for along, across, half, at in ((x, y, hx, -hy), (x, y, hx, hy), (y, x, hy, -hx), (y, x, hy, hx)):
        found, place = _on_edge(along, across - at, -half, half, slack)
        new = ~held[found]
        found, place = found[new], place[new]
        held[found] = True
        wx[found], wy[found] = (place, at) if along is x else (at, place)
    at = np.flatnonzero(held)
    return at, wx[at] + cx, wy[at] + cy


def _occupied(places: DataFrame, g: int) -> np.ndarray:
    """Which cells [x, y] of a grid hold a site; bitmaps are merged, so a few kilobytes a task travel."""
    v = F.expr(f"cast({cell_expr('qx', str(g))} as long) * {g} + {cell_expr('qy', str(g))} + 1").alias("v")
    maps = places.select(v).groupBy(F.expr("bitmap_bucket_number(v)").alias("b")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(v))").alias("bits"))
    full = np.zeros(-(-g * g // 32768) * 32768, bool)
    for r in maps.collect():
        full[(r["b"] - 1) * 32768 : r["b"] * 32768] = np.unpackbits(np.frombuffer(r["bits"], np.uint8), bitorder="little")
    return full[: g * g].reshape(g, g)


def _steps(full: np.ndarray) -> np.ndarray:
    """From each cell's centre to the nearest centre of a full cell, in cells."""
    g, line = len(full), np.where(full, 0.0, np.inf)
    for j in range(1, g):
        line[:, j] = np.minimum(line[:, j], line[:, j - 1] + 1)
    for j in range(g - 2, -1, -1):
        line[:, j] = np.minimum(line[:, j], line[:, j + 1] + 1)
    out, at = np.full((g, g), np.inf), np.arange(g, dtype=float)[:, None]
    for k in range(g):
        np.minimum(out, (at - k) ** 2 + line[k] ** 2, out=out)
    return np.sqrt(out)


def _edges(box: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct edges (0 along x or 1 along y, where across, lo, hi, slack) of boxes, and the four edge numbers of each box."""
    xlo, ylo, xhi, yhi = box.T
    four = [np.stack([np.full(len(box), a), at, lo, hi], 1) for a, at, lo, hi in ((0.0, ylo, xlo, xhi), (0.0, yhi, xlo, xhi), (1.0, xlo, ylo, yhi), (1.0, xhi, ylo, yhi))]
    edges, number = np.unique(np.concatenate(four), axis=0, return_inverse=True)
    number = number.reshape(4, -1)
    slack = np.zeros(len(edges))
    for each in number:
        np.maximum.at(slack, each, 1e-9 * (((xhi - xlo) / 2) ** 2 + ((yhi - ylo) / 2) ** 2) + 1e-6)
    return np.column_stack([edges, slack]), number.T


def _cut(edges: np.ndarray, steps: np.ndarray, most: int) -> np.ndarray | None:
    """Pieces (edge, lo, hi, x, y, r) of edges, short where sites are near: sites nearest on a piece are within r of its
    middle (x, y). None if there are more than ``most``."""
    g, out, total = len(steps), [], 0
    w = SIDE / g
    e, lo, hi = np.arange(len(edges)), edges[:, 2], edges[:, 3]
    while len(e):
        along, mid, half = edges[e, 0] == 0, (lo + hi) / 2, (hi - lo) / 2
        x, y = np.where(along, mid, edges[e, 1]), np.where(along, edges[e, 1], mid)
        cx, cy = (np.clip(np.floor((v - 1) / w), 0, g - 1).astype(np.int64) for v in (x, y))
        bound = steps[cx, cy] * w + np.hypot(x - 1 - (cx + 0.5) * w, y - 1 - (cy + 0.5) * w) + 0.7072 * w
        split = half > np.maximum(w / 2, bound / 4)
        kept = ~split
        total += len(e)
        if total > 2 * most:
            return None
        r = (bound + 2 * half) * (1 + 1e-9) + 2 + np.sqrt(edges[e, 4])
        out.append(np.stack([e, lo, hi, x, y, r], 1)[kept])
        e, lo, hi = np.repeat(e[split], 2), np.stack([lo[split], mid[split]], 1).ravel(), np.stack([mid[split], hi[split]], 1).ravel()
    return np.concatenate(out)


def _runs(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """first, first + 1, .. of each run, ``size`` numbers, one run after another."""
    return np.repeat(first - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())


def _slices(size: np.ndarray, most: int):
    """Slices of a list whose sizes sum up to about ``most``."""
    group = np.cumsum(size) // most
    cut = np.r_[0, np.flatnonzero(np.diff(group)) + 1, len(size)]
    return [slice(a, b) for a, b in zip(cut[:-1], cut[1:], strict=True) if b > a]


def _near_edges(x: np.ndarray, y: np.ndarray, edges: np.ndarray, pieces: np.ndarray, g: int) -> tuple[np.ndarray, np.ndarray]:
    """(edge, site number) of the sites that are nearest of these, within the slack, somewhere on an edge; and a few more.

    On a piece a site is left out if it lies above the lower of the sites nearest at the two ends: squared distances less
    that of the place are lines, so this is a convex function, least at an end or where those two are equal.
    """
    w = SIDE / g
    cell = lambda v: np.clip(np.floor((v - 1) / w), 0, g - 1).astype(np.int64)
    place = cell(x) * g + cell(y)
    order = np.argsort(place, kind="stable")
    x, y, starts = x[order], y[order], np.searchsorted(place[order], np.arange(g * g + 1))
    px, py, r = pieces[:, 3], pieces[:, 4], pieces[:, 5] + 2  # cells of sites by rounding
    x0, x1, y0, y1 = cell(px - r), cell(px + r), cell(py - r), cell(py + r)
    got = []
    for part in _slices(x1 - x0 + 1, 1_000_000):
        wide = (x1 - x0 + 1)[part]
        of = np.repeat(np.arange(part.start, part.stop), wide)
        column = _runs(x0[part], wide) * g
        a, size = starts[column + y0[of]], starts[column + y1[of] + 1] - starts[column + y0[of]]
        whole = np.bincount(of - part.start, size, part.stop - part.start).astype(np.int64)  # of a piece, which stays in one slice
        edge_of = np.r_[0, np.cumsum(wide)]
        for some in _slices(whole, 2_000_000):
            spans = slice(edge_of[some.start], edge_of[some.stop])
            site, piece = _runs(a[spans], size[spans]), np.repeat(of[spans], size[spans])
            near = (x[site] - px[piece]) ** 2 + (y[site] - py[piece]) ** 2 <= r[piece] ** 2
            site, piece = site[near], piece[near]
            if not len(site):
                continue
            head = np.flatnonzero(np.r_[True, np.diff(piece) > 0])
            group = np.cumsum(np.r_[False, np.diff(piece) > 0])
            edge, lo, hi = pieces[piece, 0].astype(np.int64), pieces[piece, 1], pieces[piece, 2]
            along = edges[edge, 0] == 0
            u, v = np.where(along, x[site], y[site]), np.where(along, y[site], x[site]) - edges[edge, 1]
            at_lo, at_hi = (u - lo) ** 2 + v * v, (u - hi) ** 2 + v * v
            ends = []
            for f in (at_lo, at_hi):
                least = np.flatnonzero(f == np.minimum.reduceat(f, head)[group])[::-1]
                first = np.zeros(len(head), np.int64)
                first[group[least]] = least
                ends.append(first[group])
            i, j = ends
            gap = np.minimum(at_lo - at_lo[i], at_hi - at_hi[j])
            with np.errstate(divide="ignore", invalid="ignore"):
                t = (at_lo[i] - at_lo[j]) / (2 * (u[i] - u[j]))
            t = np.where(np.isfinite(t), np.clip(t, 0, hi - lo), 0)
            gap = np.minimum(gap, np.maximum(at_lo - at_lo[i] - 2 * (u - u[i]) * t, at_lo - at_lo[j] - 2 * (u - u[j]) * t))
            keep = gap <= edges[edge, 4] + 1e-14 * (at_lo + at_hi) + 1
            got.append(np.unique(edge[keep] * len(x) + site[keep]))
    both = np.unique(np.concatenate(got)) if got else np.zeros(0, np.int64)
    return both // max(len(x), 1), order[both % max(len(x), 1)]


#: Most pieces of edges that are broadcast; owners of more are sought by joins on bins.
PIECES = 2_000_000
#: Cells a side of the map of where sites are.
MAP = 512
#: Sites that a task looks at together.
TOGETHER = 500_000


def _inside(boxes: DataFrame, places: DataFrame, key: list[str], g: int) -> DataFrame:
    """Sites in a box own their own place; boxes, which are broadcast, meet them on bins at least as wide as the box."""
    top, w = _levels(g), SIDE / g
    level = F.ceil(F.log2(F.greatest(F.col("xhi") - F.col("xlo"), F.col("yhi") - F.col("ylo"), F.lit(1.0)) / w)).cast("int")
    box = boxes.withColumn("l", F.least(F.lit(top), F.greatest(F.lit(0), level)))
    levels = [r["l"] for r in box.select("l").distinct().collect()]
    size = w * F.pow(F.lit(2.0), F.col("l"))
    last = F.floor((g - 1) / F.pow(F.lit(2.0), F.col("l"))).cast("int")
    bin_ = lambda c, d: F.greatest(F.lit(0), F.least(last, F.floor((F.col(c) - 1 + d) / size).cast("int")))
    box = box.withColumn("bx", F.explode(F.sequence(bin_("xlo", -1), bin_("xhi", 1)))).withColumn("by", F.explode(F.sequence(bin_("ylo", -1), bin_("yhi", 1))))
    binned = places.withColumn("l", F.explode(F.array(*map(F.lit, levels))))
    for c, q in (("bx", "qx"), ("by", "qy")):
        binned = binned.withColumn(c, F.call_function("shiftright", F.expr(cell_expr(q, str(g))), "l"))
    held = binned.join(F.broadcast(box), ["l", "bx", "by"]).where("qx between xlo and xhi and qy between ylo and yhi")
    return held.select(*key, "site_id", "qx", "qy", F.col("qx").cast("double").alias("wx"), F.col("qy").cast("double").alias("wy"), "n")


def _at_edges(places: DataFrame, edges: np.ndarray, pieces: np.ndarray, g: int) -> DataFrame:
    """(edge, site_id, qx, qy, wx, wy, n): sites nearest somewhere on an edge. Each task tells what of its own sites may be,
    about the root of their number, so few travel; these are compared edge by edge."""
    shared = places.sparkSession.sparkContext.broadcast((edges, pieces))
    names = ["site_id", "qx", "qy", "n"]

    def look(held):
        t = pa.Table.from_batches(held)
        edge, site = _near_edges(t.column("qx").to_numpy().astype(float), t.column("qy").to_numpy().astype(float), *shared.value, g)
        return t.take(pa.array(site)).add_column(0, "edge", pa.array(edge, pa.int64())).combine_chunks().to_batches()

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            held, rows = [*held, batch], rows + batch.num_rows
            if rows >= TOGETHER:
                yield from look(held)
                held, rows = [], 0
        if rows:
            yield from look(held)

    def compare(t: pa.Table) -> pa.Table:
        across, at, lo, hi, slack = shared.value[0][t.column("edge")[0].as_py()]
        x, y = t.column("qx").to_numpy().astype(float), t.column("qy").to_numpy().astype(float)
        mid, half = (lo + hi) / 2, (hi - lo) / 2
        found, place = _on_edge(*((y - mid, x - at) if across else (x - mid, y - at)), -half, half, slack)
        w = (np.full(len(found), at), place + mid) if across else (place + mid, np.full(len(found), at))
        out = t.take(pa.array(found))
        return pa.table({c: out.column(c) for c in ("edge", "site_id", "qx", "qy")} | {"wx": pa.array(w[0], pa.float64()), "wy": pa.array(w[1], pa.float64()), "n": out.column("n")})

    near = places.select(*names).mapInArrow(run, "edge long, site_id long, qx long, qy long, n long")
    return near.groupBy("edge").applyInArrow(compare, "edge long, site_id long, qx long, qy long, wx double, wy double, n long")


def owners(boxes: DataFrame, pois: DataFrame, key: list[str], g: int | None = None) -> DataFrame:
    """(key.., site_id, qx, qy, wx, wy, n): owners of each box with a point of the box that each owns and their POIs.

    Sites are read several times, so they are made once. A site in the box is an owner; one outside is an owner if it is
    nearest somewhere on an edge, so only sites along edges are compared. Boxes with too many pieces of edges to be
    broadcast meet sites by joins on bins.
    """
    places = reliable(sites(pois))
    count = places.count()
    if g is None:
        g = max(1, int((max(1, count) / 4) ** 0.5))
    if not count or boxes.count() > PIECES // 4:
        return _owners_by_bins(boxes, places, key, g)
    table = boxes.select(*key, "xlo", "ylo", "xhi", "yhi").toArrow()
    edges, number = _edges(np.stack([table.column(c).to_numpy().astype(float) for c in ("xlo", "ylo", "xhi", "yhi")], 1))
    m = min(MAP, g)
    pieces = _cut(edges, _steps(_occupied(places, m)), PIECES)
    if pieces is None:
        return _owners_by_bins(boxes, places, key, g)
    small = boxes.sparkSession.createDataFrame(table)
    four = pa.concat_tables([table.append_column("edge", pa.array(number[:, k], pa.int64())) for k in range(4)])
    met = _at_edges(places, edges, pieces, m).join(F.broadcast(boxes.sparkSession.createDataFrame(four)), "edge")
    met = met.where("not (qx between xlo and xhi and qy between ylo and yhi)")
    met = met.groupBy(*key, "site_id", "qx", "qy", "n").agg(F.min(F.struct("wx", "wy")).alias("w"))
    met = met.select(*key, "site_id", "qx", "qy", "w.wx", "w.wy", "n")
    return _inside(small, places, key, g).unionByName(met)


def _owners_by_bins(boxes: DataFrame, places: DataFrame, key: list[str], g: int) -> DataFrame:
    """``owners`` by joins: every box meets the sites that may own a part of it."""
    found = candidates(boxes, places, key, g)
    kinds = dict(boxes.dtypes)

    def clip(part: pd.DataFrame) -> pd.DataFrame:
        first = part.iloc[0]
        box = (first["xlo"], first["ylo"], first["xhi"], first["yhi"])
        x, y = part["qx"].to_numpy(float), part["qy"].to_numpy(float)
        at, wx, wy = _pieces(x, y, box)
        out = {k: np.full(len(at), first[k]) for k in key}
        out |= {c: part[c].to_numpy()[at] for c in ("site_id", "qx", "qy")}
        return pd.DataFrame(out | {"wx": wx, "wy": wy})

    schema = ", ".join(f"{k} {kinds[k]}" for k in key) + ", site_id long, qx long, qy long, wx double, wy double"
    return found.groupBy(*key).applyInPandas(clip, schema).join(places.select("site_id", "n"), "site_id").select(*key, "site_id", "qx", "qy", "wx", "wy", "n")
