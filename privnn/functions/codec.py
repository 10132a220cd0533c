"""POIs as equal-length bit strings: big-endian x, then y, 32 bits each; all zeros is a dummy."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def encode(qx: Column, qy: Column) -> Column:
    return F.unhex(F.concat(F.lpad(F.hex(qx.cast("long")), 8, "0"), F.lpad(F.hex(qy.cast("long")), 8, "0")))


def decode_x(obj: Column) -> Column:
    return F.conv(F.hex(F.substring(obj, 1, 4)), 16, 10).cast("long")


def decode_y(obj: Column) -> Column:
    return F.conv(F.hex(F.substring(obj, 5, 4)), 16, 10).cast("long")


def bit_list(obj: Column, bits: int = 64) -> Column:
    """Array of the bits of a record of at most 64, the highest first."""
    value = F.concat(F.lpad(F.conv(F.hex(obj), 16, 2), bits, "0"))
    return F.transform(F.split(value, ""), lambda b: b.cast("int"))
