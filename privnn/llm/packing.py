"""Best-fit packing of documents into token sequences by linear grouping.

Only the histogram of lengths (at most ``capacity`` numbers, whatever the input) reaches the driver. There the large
lengths are cut into groups of equal cardinality and rounded up to the largest of their group; a linear program over the
few rounded sizes, solved by column generation, gives configurations; actual lengths take the slots of their group, and
the small lengths fill the gaps by best fit. The plan is a list of runs "the items of length l with ranks a..b go to
sequences s.. at offset o", so placing an item is one binary search. Its size depends on the capacity, not on the input.
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_right
from collections import defaultdict
from functools import cache
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import CACHES, checkpoint, lean, ranges, read

CAPACITY, GROUPS, SMALL = 2048, 96, 0.25


# --- plan on the histogram ------------------------------------------------------------------------


def _priced(sizes: np.ndarray, price: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The pattern of greatest total price that fits, and that price."""
    levels = capacity // int(sizes.min())
    room = np.arange(capacity + 1)[None, :] - sizes[:, None]
    fits, room = room >= 0, np.maximum(room, 0)
    best, choice = np.zeros(capacity + 1), []
    for level in range(levels):
        if level == levels - 1:  # only the whole capacity is asked for
            last = np.where(fits[:, -1], best[room[:, -1]] + price, -1.0)
            top, at = np.array([last.max()]), np.array([last.argmax()])
            choice.append(np.where(top > best[-1] + 1e-12, at, -1))
            value = max(float(top[0]), float(best[-1]))
        else:
            worth = np.where(fits, best[room] + price[:, None], -1.0)
            at = worth.argmax(axis=0)
            top = worth[at, np.arange(capacity + 1)]
            choice.append(np.where(top > best + 1e-12, at, -1))
            best = np.maximum(best, top)
    pattern, c = np.zeros(len(sizes), np.int64), capacity
    for level in reversed(range(levels)):
        i = choice[level][-1 if level == levels - 1 else c]
        if i >= 0:
            pattern[i] += 1
            c -= sizes[i]
    return value, pattern


def configurations(sizes: np.ndarray, demand: np.ndarray, capacity: int, rounds: int = 1500) -> list[tuple[np.ndarray, float]]:
    """Patterns (count of each size) and how often each is used in the fractional optimum; sizes are distinct."""
    k = len(sizes)
    basis = np.diag(capacity // sizes).astype(float)  # a column is a pattern
    x = demand / np.diag(basis)
    for _ in range(rounds):
        value, pattern = _priced(sizes, np.linalg.solve(basis.T, np.ones(k)), capacity)
        if value <= 1 + 1e-7:
            break
        step = np.linalg.solve(basis, pattern.astype(float))
        ratio = np.where(step > 1e-9, x / np.where(step > 1e-9, step, 1), np.inf)
        out = int(np.argmin(ratio))
        basis[:, out] = pattern
        x = np.linalg.solve(basis, demand.astype(float))
    return [(np.rint(basis[:, i]).astype(np.int64), float(n)) for i, n in enumerate(x) if n > 1e-9]


class _Bins:
    """Sequences as runs of equal fill; placing splits runs and notes (length, first rank, count, sequence, offset)."""

    def __init__(self, capacity: int):
        self.capacity, self.free, self.opened = capacity, defaultdict(list), 0
        self.plan: list[tuple[int, int, int, int, int]] = []
        self.rank: dict[int, int] = defaultdict(int)

    def open(self, count: int) -> list[tuple[int, int, int]]:
        self.opened += count
        return [(self.opened - count, count, 0)]

    def put(self, length: int, run: tuple[int, int, int], count: int) -> list[tuple[int, int, int]]:
        """Place ``count`` items in the first bins of a run; the runs after that, the filled one first."""
        first, n, used = run
        self.plan.append((length, self.rank[length], count, first, used))
        self.rank[length] += count
        rest = [(first + count, n - count, used)] if n > count else []
        return [(first, count, used + length), *rest]

    def keep(self, runs) -> None:
        for first, n, used in runs:
            if n and used < self.capacity:
                self.free[self.capacity - used].append((first, n, used))


def _best_fit(bins: _Bins, length: int, count: int) -> None:
    while count:
        room = min((r for r, runs in bins.free.items() if r >= length and runs), default=None)
        if room is None:
            run = bins.open((count + bins.capacity // length - 1) // (bins.capacity // length))[0]
        else:
            run = bins.free[room].pop()
        take = min(count, run[1])
        count -= take
        bins.keep(bins.put(length, run, take))


def plan(lengths: np.ndarray, counts: np.ndarray, capacity: int = CAPACITY, groups: int = GROUPS, small: float = SMALL) -> tuple[np.ndarray, int]:
    """Runs (length, first rank, count, sequence, offset) that place every item, and the number of sequences.

    Lengths of up to ``small`` of the capacity are left to best fit. That is tried against leaving all of them to it,
    and the plan of fewer sequences is kept, so none is worse than best fit decreasing.
    """
    todo = {int(n): int(c) for n, c in zip(lengths, counts, strict=True) if c}
    bins = min((_grouped(dict(todo), capacity, groups, bound) for bound in (small, 1.0)), key=lambda b: b.opened)
    return np.array(sorted(bins.plan), np.int64).reshape(-1, 5), bins.opened


def _grouped(todo: dict[int, int], capacity: int, groups: int, small: float) -> _Bins:
    bins = _Bins(capacity)
    large = sorted((n for n in todo if n > small * capacity), reverse=True)
    if large:
        each = max(1, -(-sum(todo[n] for n in large) // groups))
        demand: dict[int, int] = defaultdict(int)  # by the greatest length of each group
        top = room = 0
        for n in large:
            c = todo[n]
            while c:
                if not room:
                    top, room = n, each
                take = min(c, room)
                demand[top] += take
                c, room = c - take, room - take
        size, left = np.array(list(demand), np.int64), np.array(list(demand.values()), np.int64)
        found = configurations(size, left, capacity)
        have = large[::-1]  # lengths still to be placed, ascending

        def fill(pattern: np.ndarray, times: int) -> None:
            """Open sequences of this pattern and put in each slot the longest document that leaves the later slots theirs.

            That may be one of a longer group; its own slot is then filled by a shorter one, so no pattern lacks documents.
            """
            some = np.flatnonzero(pattern)
            times = int(min([times, *(left[some] // pattern[some])]))
            if not times:
                return
            left[some] -= times * pattern[some]
            runs, later = bins.open(times), int(size @ pattern)
            for i in np.repeat(some, pattern[some]):
                later -= int(size[i])
                after = []
                for run in runs:
                    while run and run[1]:
                        at = bisect_right(have, capacity - run[2] - later) - 1
                        n = have[at]
                        take = min(todo[n], run[1])
                        filled, *rest = bins.put(n, run, take)
                        after.append(filled)
                        run = rest[0] if rest else None
                        todo[n] -= take
                        if not todo[n]:
                            del have[at]
                runs = after
            bins.keep(runs)

        for pattern, times in found:
            fill(pattern, int(times))
        for pattern, _ in sorted(found, key=lambda f: int(f[1]) - f[1]):  # what was rounded down, the greatest first
            fill(pattern, 1)
        for n in reversed(have):
            _best_fit(bins, n, todo[n])
    for n in sorted((n for n in todo if n <= small * capacity), reverse=True):
        _best_fit(bins, n, todo[n])
    return bins


# --- tokens -----------------------------------------------------------------------------------------


_END = np.zeros(1, np.int64)


@cache
def word_tokens(path: str) -> WordTokens:
    """One tokenizer and cache a process, shared by the tasks that a Python worker runs in turn."""
    return WordTokens(path)


CACHES.append(word_tokens.cache_clear)


class _Numbers(dict):
    """Keys numbered in the order they come."""

    def __missing__(self, key: bytes) -> int:
        self[key] = number = len(self)
        return number


#: Letters as UTF-8 (ASCII, and those of Latin-1 and of U+0140 to U+017F) and the other ASCII signs but apostrophes.
_LETTERS = rb"(?:[A-Za-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf]|\xc5[\x80-\xbf])+"
_SIGNS = rb"[!-&(-/:-@\[-`{-~]+"
_PLAIN = re.compile(rb"(?:%s|[0-9]|%s| )+" % (_LETTERS, _SIGNS)).fullmatch
_ATOMS = re.compile(rb"%s|[0-9]|%s| " % (_LETTERS, _SIGNS)).findall


class WordTokens:
    """Ids of texts, one white-space-separated chunk at a time, through bounded caches.

    White space always ends a token and is dropped, so the ids of a text are those of its chunks in a row. Runs of
    letters, single digits and runs of other signs are words of their own to the tokenizer, so new chunks of nothing else
    are put together from such atoms, and only new atoms are encoded, many in one text: a word's last id is one that
    closes words.
    """

    CACHE, STEP, TOGETHER = 400_000, 8_000, 500

    def __init__(self, path: str, end: int = 0):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # one thread a task
        from tokenizers import Tokenizer

        self.tokenizer, self.end = Tokenizer.from_file(path), end
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[i for word, i in vocabulary.items() if word.endswith("</w>")]] = True
        self._clear()

    def _clear(self) -> None:
        self.seen, self.atoms = _Numbers({b"": 0}), _Numbers({b" ": 0})
        self.flat, self.size = np.array([self.end], np.uint32), np.array([1], np.int64)
        self.atom_flat, self.atom_size = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def _each(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        ids = [e.ids for e in self.tokenizer.encode_batch_fast([t.decode() for t in texts], add_special_tokens=False)]
        return np.array([x for i in ids for x in i], np.uint32), np.fromiter(map(len, ids), np.int64, len(ids))

    def _together(self, atoms: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids and sizes of atoms, encoded as one text; each apart where the closing ids do not tell them apart."""
        flat, _ = self._each([b" ".join(atoms)])
        ends = np.flatnonzero(self.closes[flat]) + 1
        if len(ends) != len(atoms) or len(flat) != ends[-1]:
            return self._each(atoms)
        return flat, np.diff(ends, prepend=0)

    def _compose(self, chunks: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        found, known = _ATOMS(b" ".join(chunks)), len(self.atoms)
        number = np.fromiter(map(self.atoms.__getitem__, found), np.int64, len(found))
        if len(self.atoms) > known:
            new = list(islice(self.atoms, known, None))
            parts = [self._together(new[lo : lo + self.TOGETHER]) for lo in range(0, len(new), self.TOGETHER)]
            self.atom_flat, self.atom_size = np.concatenate([self.atom_flat, *(f for f, _ in parts)]), np.concatenate([self.atom_size, *(n for _, n in parts)])
        n = self.atom_size[number]
        flat = self.atom_flat[ranges((np.cumsum(self.atom_size) - self.atom_size)[number], n)]
        return flat, np.bincount(np.cumsum(number == 0), n, len(chunks)).astype(np.int64)

    def _encode(self, chunks: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        whole = b" ".join(chunks)
        if b"<|" not in whole and _PLAIN(whole):
            return self._compose(chunks)
        odd = np.array([b"<|" in c or not _PLAIN(c) for c in chunks])
        parts = [(f([c for c, o in zip(chunks, odd.tolist(), strict=True) if o == kind])) for f, kind in ((self._each, True), (self._compose, False)) if (odd == kind).any()]
        flat, n = (np.concatenate(x) for x in zip(*parts, strict=True))
        back = np.argsort(np.argsort(~odd, kind="stable"), kind="stable")  # odd ones come first
        return flat[ranges((np.cumsum(n) - n)[back], n[back])], n[back]

    def batch(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids, each text closed by ``end``, and the number of each text."""
        if len(self.seen) > self.CACHE or len(self.atoms) > self.CACHE:
            self._clear()
        seen, known = self.seen, len(self.seen)
        number, sizes = [], []
        for t in texts:
            # lower-casing A-Z here only makes chunks meet in the cache; control strings keep their case
            chunks = (t.encode() if "<|" in t else t.encode().lower()).split()
            number.append(np.fromiter(map(seen.__getitem__, chunks), np.int64, len(chunks)))
            number.append(_END)
            sizes.append(len(chunks) + 1)
        if len(seen) > known:
            new = list(islice(seen, known, None))
            parts = [self._encode(new[lo : lo + self.STEP]) for lo in range(0, len(new), self.STEP)]
            self.flat, self.size = np.concatenate([self.flat, *(f for f, _ in parts)]), np.concatenate([self.size, *(n for _, n in parts)])
        if not texts:
            return self.flat[:0], self.size[:0]
        order, sizes = np.concatenate(number), np.array(sizes, np.int64)
        n = self.size[order]
        return self.flat[ranges((np.cumsum(self.size) - self.size)[order], n)], np.add.reduceat(n, np.cumsum(sizes) - sizes)


def pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, piece, start, length, ids_crc32, task, rank: the rank is within the task and length."""

    def run(batches):
        from pyspark import TaskContext

        tokens, task = word_tokens(vocabulary), TaskContext.get().partitionId()
        ranks = np.zeros(capacity + 1, np.int64)
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                ids, n = tokens.batch([t or "" for t in part.column(1).to_pylist()])
                count = -(-n // capacity)
                doc = np.repeat(np.arange(len(n)), count)
                piece = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
                start = piece * capacity
                length = np.minimum(capacity, n[doc] - start)
                begin = (np.cumsum(n) - n)[doc] + start
                raw = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(begin.tolist(), (begin + length).tolist(), strict=True)]
                order = np.argsort(length, kind="stable")
                sorted_ = length[order]
                heads = np.flatnonzero(np.concatenate([[True], sorted_[1:] != sorted_[:-1]])) if len(order) else order
                run_ = np.diff(heads, append=len(order))
                rank = np.empty(len(order), np.int64)
                rank[order] = np.arange(len(order)) - np.repeat(heads, run_) + ranks[sorted_]
                ranks[sorted_[heads]] += run_
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).take(pa.array(doc)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crc, pa.int64()), pa.array(np.full(len(doc), task, np.int64)), pa.array(rank)],
                    [id_col, "piece", "start", "length", "ids_crc32", "task", "rank"],
                )

    chosen = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col))
    return chosen.mapInArrow(lean(run, keep=True), f"`{id_col}` long, piece int, start long, length long, ids_crc32 long, task long, rank long")


def pack_documents(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, groups: int = GROUPS, small: float = SMALL, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, sequence_id, offset.

    Null and empty texts are the end id alone; null and repeated ids are pieces like others; an empty table gives an
    empty result. Ranks of equal lengths come from counts per task, so no length, however common, meets in one task.
    """
    cut = checkpoint(pieces(docs, vocabulary, capacity, id_col, text_col))
    per_task = cut.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    offsets = checkpoint(per_task.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"), "n"))
    histogram = offsets.groupBy("length").agg(F.sum("n").alias("n")).collect()
    runs, _ = plan(np.array([r[0] for r in histogram], np.int64), np.array([r[1] for r in histogram], np.int64), capacity, groups, small)
    shared = docs.sparkSession.sparkContext.broadcast(runs)

    def place(batches):
        length, first, _, sequence, offset = shared.value.T
        key = (length << 48) + first
        for batch in batches:
            n, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("length", "rank"))
            at = np.searchsorted(key, (n << 48) + rank, "right") - 1
            columns = [*batch.columns[:5], pa.array(sequence[at] + rank - first[at], pa.int64()), pa.array(offset[at], pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, [id_col, "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = cut.join(offsets.select("length", "task", "before"), ["length", "task"]).select(F.col(id_col), "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("before")).alias("rank"))
    return ranked.mapInArrow(lean(place, keep=True), f"`{id_col}` long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def default_vocabulary() -> str:
    from privnn import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(read(spark, sf_dir, "documents"), default_vocabulary())
