"""Shape of the matrix: rows against columns, and what each shape discloses."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def cost(s, r, m, k):
    """Bits sent: one number a column, one reply a row and bit. Works on numbers and columns alike."""
    return k * s + k * m * r


def best(n: int, m: int, rounding: str = "paper") -> tuple[int, int]:
    """(rows, columns) of least communication. ``paper`` rounds the real optimum up; ``argmin`` tries all that may be less once the columns are whole."""
    r = max(1, math.ceil(math.sqrt(n / m)))
    if rounding == "argmin":
        # rounding adds less than one, so rows stay where the real cost is within one of its least
        wide = 3 + 2 * math.isqrt(-(-r // m))
        r = min(range(max(1, r - wide), r + wide + 1), key=lambda x: cost(-(-n // x), x, m, 1))
    return r, -(-n // r)


def best_rows(n: Column, m: Column) -> Column:
    return F.greatest(F.lit(1), F.ceil(F.sqrt(n / m))).cast("long")


def disclosure(r: Column, pmax: Column) -> Column:
    """POIs learned at most: all of a column."""
    return r * pmax


def root_reveal(n: Column) -> Column:
    """Entries of the root that everyone receives: one a column, so bucket methods keep the matrix square."""
    return F.ceil(F.sqrt(n)).cast("long")
