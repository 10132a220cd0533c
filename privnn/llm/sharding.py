"""Sharding by a permutation-filled lookup table, with built-in functions only.

Every shard walks the slots of a table of prime size in an order of its own (an offset and a step from its name) and the
shards take turns claiming their next free slot. The table is filled once on the driver, whose work is bounded by its
size, and is broadcast; placing a row is one hash and one lookup. Removing a shard moves few rows besides its own.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read

SLOTS, SHARDS = 4099, 16
MAX_SLOTS = 1_000_003  # what is broadcast stays under 12 MB


def _digits(text: str, lo: int) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[lo : lo + 15], 16)


def table(shards: list[str], slots: int = SLOTS) -> list[int]:
    """Shard number of each slot. ``slots`` must be prime, at least the number of shards, at most MAX_SLOTS."""
    if slots > MAX_SLOTS or slots < max(2, len(shards)) or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)) or not shards:
        raise ValueError("slots must be a prime from the number of shards to MAX_SLOTS")
    names = sorted(set(shards))
    place = [_digits(n, 0) % slots for n in names]
    step = [_digits(n, 15) % (slots - 1) + 1 for n in names]
    out, filled = [-1] * slots, 0
    while True:
        for i in range(len(names)):
            while out[place[i]] >= 0:
                place[i] = (place[i] + step[i]) % slots
            out[place[i]] = i
            filled += 1
            if filled == slots:
                return out


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """Slot of a key: sixty bits of the MD5 of its text; a null key counts as empty."""
    text = F.coalesce(key.cast("string"), F.lit(""))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long") % slots).cast("int")


def place(rows: DataFrame, key_col: str, shards: list[str], slots: int = SLOTS, shard_col: str = "shard") -> DataFrame:
    """``rows`` with ``slot`` and the shard's name; columns of those names are replaced, the key column too if it has one.

    Null keys all go to one slot; equal keys share a shard; an empty table stays empty.
    """
    names = sorted(set(shards))
    filled = ",".join(map(str, table(names, slots)))
    lookup = rows.sparkSession.range(1).select(F.posexplode(F.split(F.lit(filled), ",")).alias("slot", "_shard"))
    named = F.element_at(F.array(*map(F.lit, names)), F.col("_shard").cast("int") + 1)
    kept = [c for c in rows.columns if c not in ("slot", shard_col)]
    keyed = rows.select(*[F.col(f"`{c}`") for c in kept], slot_of(F.col(key_col), slots).alias("slot"))
    return keyed.join(F.broadcast(lookup.select("slot", named.alias(shard_col))), "slot")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = [f"shard-{i:02d}" for i in range(SHARDS)]
    docs = read(spark, sf_dir, "documents").select("doc_id")
    now = place(docs, "doc_id", names)
    without = place(now.select("doc_id", F.col("shard").alias("_now")), "doc_id", names[:-1])
    return without.select("doc_id", "slot", F.col("_now").alias("shard"), F.col("shard").alias("shard_after_loss"))

