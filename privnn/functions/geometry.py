"""Distances and cells as column expressions, exact in longs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..sources.poi import SIDE


def dist2(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def cell_expr(q: str, g: str) -> str:
    """SQL text of the row or column, from 0, of a coordinate in a grid of ``g`` cells a side; integer division."""
    return f"cast((({q}) - 1) * ({g}) div {SIDE} as int)"


def mindist2(px: Column, py: Column, xlo: Column, ylo: Column, xhi: Column, yhi: Column) -> Column:
    """Squared distance from a point to a rectangle; 0 inside."""
    zero = F.lit(0).cast("long")
    dx = F.greatest(xlo - px, px - xhi, zero)
    dy = F.greatest(ylo - py, py - yhi, zero)
    return dx * dx + dy * dy
