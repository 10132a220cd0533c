"""Binary Golay code [23, 12]: perfect, radius 3. Used as a fuzzy hash of short bit segments.

The keys of a segment are the message indices that it, and it with any one bit flipped, decode to. Two segments that
differ in at most two bits have a common word within one flip of each, hence a common key.
"""

from __future__ import annotations

from functools import cache
from itertools import combinations

import numpy as np

GENERATOR = 0xC75  # x^11 + x^10 + x^6 + x^5 + x^4 + x^2 + 1, fixed value
LENGTH, CHECK = 23, 11


def syndrome(words: np.ndarray) -> np.ndarray:
    rest = words.astype(np.int64).copy()
    for bit in range(LENGTH - 1, CHECK - 1, -1):
        hit = (rest >> bit) & 1 == 1
        rest[hit] ^= GENERATOR << (bit - CHECK)
    return rest


@cache
def _errors() -> np.ndarray:
    patterns = np.array([sum(1 << i for i in c) for w in range(4) for c in combinations(range(LENGTH), w)])
    table = np.empty(1 << CHECK, np.int64)
    table[syndrome(patterns)] = patterns
    return table


def decode(words: np.ndarray) -> np.ndarray:
    """Index (12 bits) of the one codeword within three bits of each word."""
    return (words ^ _errors()[syndrome(words)]) >> CHECK


@cache
def segment_keys(bits: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """(keys, counts): distinct keys of every segment of that many bits, in its first ``counts`` columns."""
    all_words = np.arange(1 << bits)
    found = np.stack([decode(all_words), *(decode(all_words ^ (1 << i)) for i in range(bits))], axis=1)
    found.sort(axis=1)
    fresh = np.ones(found.shape, bool)
    fresh[:, 1:] = found[:, 1:] != found[:, :-1]
    counts = fresh.sum(axis=1)
    order = np.argsort(~fresh, axis=1, kind="stable")
    return np.take_along_axis(found, order, axis=1)[:, : counts.max()].astype(np.int64), counts
