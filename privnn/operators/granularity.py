"""Choice of the grid: sampled grids, a fitted cost curve, and the slope rule."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import voronoi

UNITS = {"bits": 1, "kbit": 1e3, "mbit": 1e6, "bytes": 8, "kb": 8e3, "mb": 8e6}


def comm(g, pmax, k: int = 768, poi_bits: int = 64):
    """Bits of a square grid matrix: k a column, k a bit and row. Works on numbers and columns."""
    return g * k + pmax * (k * poi_bits) * g


def work(g, pmax, poi_bits: int = 64):
    """Products of one request: every bit of every cell."""
    return pmax * poi_bits * g * g


def sample(pois: DataFrame, g_values: list[int], k: int = 768) -> DataFrame:
    """(g, n, pmax, m, comm_bits, work): the fullest cell of each sampled grid, by its Voronoi owners, in one job for all."""
    boxes = None
    for g in g_values:
        one = voronoi.grid_boxes(pois.sparkSession, g).withColumn("g", F.lit(g))
        boxes = one if boxes is None else boxes.unionByName(one)
    key = ["g", "cell_row", "cell_col"]
    own = voronoi.owners(boxes, pois, key).select(*key, "n")
    out = own.groupBy(*key).agg(F.sum("n").alias("c")).groupBy("g").agg(F.max("c").alias("pmax"))
    p = F.col("pmax").cast("long")
    return out.select("g", F.lit(pois.count()).alias("n"), p.cast("int").alias("pmax"), (p * 64).cast("int").alias("m"), comm(F.col("g"), p, k).alias("comm_bits"), work(F.col("g").cast("long"), p).alias("work"))


def random_grids(lo: int, hi: int, count: int, seed: int) -> list[int]:
    """A random sample of grid sizes with both ends."""
    rng = np.random.default_rng(seed)
    middle = rng.choice(np.arange(lo + 1, hi), size=min(count - 2, max(0, hi - lo - 1)), replace=False)
    return sorted({lo, hi, *map(int, middle)})


def fit(samples: DataFrame, family: str = "rational", unit: str = "mbit", cost_col: str = "comm_bits") -> dict:
    """Least squares with relative weights; sums are aggregated, the 3 x 3 system is solved on the driver.

    ``rational``: cost = a g + b + d / g. ``loglog``: log cost is quadratic in log g. ``none``: the samples themselves.
    """
    scale = UNITS.get(unit)
    if scale is None:
        scale = float(samples.agg(F.max(cost_col)).first()[0])
    c, g = F.col(cost_col) / scale, F.col("g").cast("double")
    if family == "none":
        points = sorted((int(r[0]), float(r[1])) for r in samples.select("g", c).collect())
        return {"family": family, "unit": unit, "points": points, "lo": points[0][0], "hi": points[-1][0], "worst_rel": 0.0}
    if family == "rational":
        basis, target, weight = [g, F.lit(1.0), 1 / g], c, 1 / (c * c)
    else:
        basis, target, weight = [F.lit(1.0), F.log(g), F.log(g) * F.log(g)], F.log(c), F.lit(1.0)
    sums = [F.sum(weight * basis[i] * basis[j]) for i in range(3) for j in range(3)] + [F.sum(weight * b * target) for b in basis]
    row = samples.agg(*sums, F.min("g"), F.max("g")).first()
    beta = np.linalg.lstsq(np.array(row[:9]).reshape(3, 3), np.array(row[9:12]), rcond=None)[0]
    out = {"family": family, "unit": unit, "c": [float(x) for x in beta], "lo": int(row[12]), "hi": int(row[13])}
    seen = samples.select("g", c.alias("c")).collect()
    out["worst_rel"] = max(abs(value(out, r["g"]) / r["c"] - 1) for r in seen)
    return out


def value(model: dict, g: float) -> float:
    if model["family"] == "none":
        return float(np.interp(g, *zip(*model["points"], strict=True)))
    a, b, d = model["c"]
    return a * g + b + d / g if model["family"] == "rational" else math.exp(a + b * math.log(g) + d * math.log(g) ** 2)


def optimum(model: dict) -> int | None:
    """Least grid from which the curve falls by less than one unit a step; None if the rational curve has no such point."""
    lo, hi = model["lo"], model["hi"]
    if model["family"] == "rational":
        a, _, d = model["c"]
        if a <= -1 or d <= 0:
            return None
        return int(min(hi, max(lo, round(math.sqrt(d / (a + 1))))))
    steps = np.linspace(lo, hi, 8 * (hi - lo) + 1)
    slope = np.gradient([value(model, g) for g in steps], steps) if len(steps) > 1 else np.zeros(1)
    ok = np.flatnonzero(slope >= -1)
    return int(round(steps[ok[0]])) if len(ok) else hi


def minimum(model: dict) -> int:
    """Grid of least fitted communication."""
    return min(range(model["lo"], model["hi"] + 1), key=lambda g: value(model, g))


def response_time_optimum(model: dict, pmax_of, ops_per_s: float, bits_per_s: float) -> int:
    """Grid of least products / ops_per_s + bits / bits_per_s, for those who know both rates."""
    scale = UNITS[model["unit"]]
    return min(range(model["lo"], model["hi"] + 1), key=lambda g: work(g, pmax_of(g)) / ops_per_s + value(model, g) * scale / bits_per_s)
