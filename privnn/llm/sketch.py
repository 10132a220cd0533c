"""Count-min sketches of window hashes, built per task, merged by slice, and broadcast under a fixed bound.

Counters saturate at two, since only "seen once" and "seen again" matter. A sketch overestimates: a window that does
repeat is always reported, one that does not repeat is reported if all its cells are shared. The width follows the
number of windows up to ``MAX_LOG2`` (2^29 cells, so at most 64 MB a row go to the driver and to each executor); past
that bound more single windows pass on to the exact stage, which drops them, and no result changes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import blocks, checkpoint, lean, mix, packed_batches, text_bytes, to_slices

DEPTH, MIN_LOG2, MAX_LOG2, SLICES_LOG2, FLUSH = 2, 16, 29, 4, 1_000_000
_SALT = [0x243F6A8885A308D3, 0x13198A2E03707344, 0xA4093822299F31D0]


def width_log2(windows: int) -> int:
    return int(min(MAX_LOG2, max(MIN_LOG2, np.ceil(np.log2(max(1, windows) * 2)))))


def cells(h: np.ndarray, row: int, log2: int) -> np.ndarray:
    return (mix(h ^ np.uint64(_SALT[row])) >> np.uint64(64 - log2)).astype(np.int64)


def encode(sorted_cells: np.ndarray) -> bytes:
    """Gaps as bytes, where 255 adds 255 and goes on; of wide gaps the low bits are packed apart."""
    gaps = np.diff(sorted_cells, prepend=-1) - 1
    shift = max(0, int(np.log2(gaps.mean() + 1)) - 6) if len(gaps) else 0
    high = gaps >> shift
    escapes = high // 255
    out = np.full(int(escapes.sum()) + len(gaps), 255, np.uint8)
    out[np.cumsum(escapes + 1) - 1] = high % 255
    low = np.packbits((gaps[:, None] >> np.arange(shift)) & 1 == 1, axis=None) if shift else np.zeros(0, np.uint8)
    return np.array([shift, len(out)], np.int64).tobytes() + out.tobytes() + low.tobytes()


def decode(blob: bytes) -> np.ndarray:
    shift, n = np.frombuffer(blob, np.int64, 2).tolist()
    raw = np.frombuffer(blob, np.uint8, n, 16)
    last = raw != 255
    high = np.diff(np.cumsum(raw.astype(np.int64))[last], prepend=0)
    if shift:
        bits = np.unpackbits(np.frombuffer(blob, np.uint8, -1, 16 + n), count=len(high) * shift).reshape(-1, shift)
        high = (high << shift) + bits @ (1 << np.arange(shift))
    return np.cumsum(high + 1) - 1


class Sketch:
    """Merged sketch as bitmaps of the cells that were hit twice or more, from what ``build`` gives."""

    def __init__(self, log2: int, packed: list[list[bytes | None]]):
        self.log2, size = log2, 1 << (log2 - SLICES_LOG2 - 3)
        self.bits = [np.zeros(1 << (log2 - 3), np.uint8) for _ in packed]
        for row, parts in zip(self.bits, packed, strict=True):
            for k, blob in enumerate(parts):
                if blob is not None:
                    row[k * size : (k + 1) * size] = np.frombuffer(pa.decompress(blob, size, codec="zstd"), np.uint8)

    def repeated(self, h: np.ndarray) -> np.ndarray:
        out = np.ones(len(h), bool)
        for row, bits in enumerate(self.bits):
            c = cells(h, row, self.log2)
            out &= (bits[c >> 3] >> (7 - (c & 7)).astype(np.uint8)) & 1 == 1
        return out


def build(texts: DataFrame, hashes, log2: int) -> tuple[int, list[list[bytes | None]]]:
    """What a task makes a ``Sketch`` of: that of ``hashes(bytes, offsets)`` over the one string column of ``texts``.

    Bitmaps are sparse, so they stay compressed, slice by slice, until a task reads them: the checkpoint, the driver and
    the copies that each executor keeps of the broadcast hold a part of their size.
    """
    cut = log2 - SLICES_LOG2

    def flush(parts):
        h = np.concatenate(parts)
        for row in range(DEPTH):
            c = np.sort(cells(h, row, log2))
            first = np.ones(len(c), bool)
            first[1:] = c[1:] != c[:-1]
            again = np.zeros(len(c), bool)
            again[:-1] = ~first[1:]
            once, twice = c[first], c[first & again]
            for kind, x in ((1, once), (2, twice)):
                bounds = np.searchsorted(x, np.arange((1 << SLICES_LOG2) + 1, dtype=np.int64) << cut)
                for s in range(1 << SLICES_LOG2):
                    if bounds[s] < bounds[s + 1]:
                        yield row << SLICES_LOG2 | s, kind, encode(x[bounds[s] : bounds[s + 1]] - (s << cut))

    def count(batches):
        def rows():
            parts, n = [], 0
            for batch in batches:
                data, offsets = text_bytes(batch.column(0))
                for lo, hi in blocks(offsets, 1 << 18):
                    h = hashes(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                    parts.append(h)
                    n += len(h)
                    if n >= FLUSH:
                        yield from flush(parts)
                        parts, n = [], 0
            if n:
                yield from flush(parts)

        yield from packed_batches(rows(), ["slice", "kind", "blob"], [pa.int32(), pa.int32(), pa.binary()])

    def merge(batches):
        counts: dict[int, np.ndarray] = {}
        for batch in batches:
            for s, kind, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                mine = counts.setdefault(s, np.zeros(1 << cut, np.uint8))
                at = decode(blob)
                # a cell that a task saw twice comes in both lists, and counts one from each
                mine[at] = np.minimum(mine[at] + 1, 2) if kind == 1 else 2
        for s, mine in counts.items():
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([pa.compress(np.packbits(mine >= 2).tobytes(), codec="zstd", asbytes=True)], pa.binary())], ["slice", "bits"])

    partial = to_slices(texts.mapInArrow(lean(count), "slice int, kind int, blob binary"), DEPTH << SLICES_LOG2)
    packed: list[list[bytes | None]] = [[None] * (1 << SLICES_LOG2) for _ in range(DEPTH)]
    # merged by all tasks at once, then fetched slice by slice: together they are 2 x 2^log2 bits, 128 MB at most
    for s, blob in checkpoint(partial.mapInArrow(lean(merge), "slice int, bits binary")).toLocalIterator():
        packed[s >> SLICES_LOG2][s & ((1 << SLICES_LOG2) - 1)] = bytes(blob)
    return log2, packed
