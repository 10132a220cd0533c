"""Hilbert curve keys as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

ORDER = 20


def key(qx: Column, qy: Column, order: int = ORDER, bits: int = 31) -> Column:
    """Key of the cell that holds a point, on a curve of ``order`` bits an axis (at most 30); coordinates have ``bits``.

    One fold over the bit positions; the accumulator packs the key and two flags, whether the axes are swapped and
    whether both bits are inverted in the quadrant reached so far.
    """
    if not 0 < order <= 30:
        raise ValueError("order must be 1 to 30")
    x, y = (F.shiftright(c.cast("long"), bits - order) for c in (qx, qy))
    steps = F.sequence(F.lit(order - 1), F.lit(0), F.lit(-1))

    def step(state: Column, i: Column) -> Column:
        swap, inv = state.bitwiseAND(1), F.shiftright(state, 1).bitwiseAND(1)
        bit = lambda v: F.call_function("shiftright", v, i).bitwiseAND(1).bitwiseXOR(inv)
        a, b = bit(x), bit(y)
        bx = a + swap * (b - a)
        by = b + swap * (a - b)
        digit = (bx * 3).bitwiseXOR(by)
        turn = 1 - by
        flags = swap.bitwiseXOR(turn) + inv.bitwiseXOR(turn * bx) * 2
        return (F.shiftright(state, 2) * 4 + digit) * 4 + flags

    return F.aggregate(steps, F.lit(0).cast("long"), step, lambda s: F.shiftright(s, 2))
