"""Removal of word windows that occur earlier, with a count-min prefilter and an exact second pass."""

from __future__ import annotations

from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sketch
from .common import MASK64, blocks, mix, narrow, pack, packed_batches, ranges, read, split_by, text_bytes, unpack
from .repeats import carried, covered, decided_rows, keyed, original_ids, removal, size_of

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Of each of two hashes: seed of the bytes, factors that join two runs of words.
_SEEDS = [(1, 0xD6E8FEB86659FD93, 0x9E3779B97F4A7C15), (2, 0xFF51AFD7ED558CCD, 0xC2B2AE3D27D4EB4F)]
FLUSH = 1_000_000  # windows that a task settles at once
_NEAR = 64  # places in a word whose values are tabulated


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word, and the number of words before each row."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    word = ~_SPACE[data]
    opens = np.zeros(len(data) + 1, bool)
    opens[offsets] = True
    before = np.zeros(len(data), bool)
    before[1:] = word[:-1]
    starts = np.flatnonzero(word & (~before | opens[:-1]))
    after = np.zeros(len(data), bool)
    after[:-1] = word[1:]
    ends = np.flatnonzero(word & (~after | opens[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def _values(place: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit value of each (place in a word << 8 | byte)."""
    return mix(place.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed * 0xA24BAED4963EE407 & MASK64))


@cache
def _tabulated(seed: int) -> np.ndarray:
    return _values(np.arange(_NEAR << 8), seed)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seeds: list[int]) -> list[np.ndarray]:
    """Per seed a hash of each word: the sum of a value of every byte at its place, so no repetitive word is special."""
    sizes = ends - starts
    if not len(sizes):
        return [np.zeros(0, np.uint64) for _ in seeds]
    heads = np.cumsum(sizes) - sizes
    place = (np.arange(int(sizes.sum())) - np.repeat(heads, sizes)) << 8
    place |= data[ranges(starts, sizes)]
    far = np.flatnonzero(place >= _NEAR << 8) if sizes.max() > _NEAR else None
    out = []
    for seed in seeds:
        if far is None:
            value = _tabulated(seed)[place]
        else:
            value = _tabulated(seed)[np.minimum(place, (_NEAR << 8) - 1)]
            value[far] = _values(place[far], seed)
        out.append(mix(np.add.reduceat(value, heads)))
    return out


def run_hashes(word: np.ndarray, width: int, left: int, right: int) -> np.ndarray:
    """Hash of every run of ``width`` words, from those of runs of 1, 2, 4, ... words."""
    out, span, have, size = None, 0, word, 1
    while True:
        if width & size:
            n = len(have) if out is None else max(0, len(out) - size)
            out = have if out is None else mix(have[: n] * np.uint64(left) + out[size : size + n] * np.uint64(right))
            span += size
        if span == width:
            return out[: max(0, len(word) - width + 1)]
        have = mix(have[:-size] * np.uint64(left) + have[size:] * np.uint64(right))
        size *= 2


def windows(data: np.ndarray, offsets: np.ndarray, width: int, hashes: int = 2):
    """(row, position in words, hash, second hash) of each window of ``width`` words, rows apart."""
    starts, ends, at = word_spans(data, offsets)
    counts = np.diff(at) - width + 1
    has = counts > 0
    if not has.any():
        e = np.zeros(0, np.int64)
        return e, e, *[e.astype(np.uint64)] * hashes
    first = ranges(at[:-1][has], counts[has])
    row = np.repeat(np.flatnonzero(has), counts[has])
    words = word_hashes(data, starts, ends, [s for s, _, _ in _SEEDS[:hashes]])
    return row, first - at[:-1][row], *[run_hashes(w, width, left, right)[first] for w, (_, left, right) in zip(words, _SEEDS, strict=False)]


def dedup_substrings(docs: DataFrame, width: int = 20, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None) -> DataFrame:
    """Remove every word covered by a window of ``width`` words that also starts earlier.

    Earlier means a smaller id, or the same document and an earlier start; windows are judged on the input. Returns
    id, text (kept words joined by a space), n_words, n_removed and the carried columns.

    Null and empty texts have no words and come back empty; null ids sort first and come back null; rows that share an
    id are judged as one document; texts of any length are read whole, one block each. A carried column that is named
    like a result comes back with ``_in`` appended; other columns are not read. An empty table gives an empty result.

    Pass one merges count-min sketches of all window hashes; pass two groups only the windows that the sketch reports as
    repeated, by 96 bits of two hashes in which every byte counts by its place (see ``word_hashes``). In a task, all but the first occurrence are settled on the spot, so a window
    found in a third of the rows is shuffled once a task.
    """
    carry = carry or []
    base = keyed(docs, id_col, text_col, carry)
    total = size_of(base)
    bound = sketch.build(base.select("_text"), lambda d, o: windows(d, o, width, 1)[2], sketch.width_log2(total // 6))
    shared = docs.sparkSession.sparkContext.broadcast(bound)

    def find(slices):
        def run(batches):
            seen = sketch.Sketch(*shared.value)

            def rows():
                parts, ids_of, n, known = [], [], 0, 0
                for batch in batches:
                    ids = batch.column(0).to_numpy()
                    data, offsets = text_bytes(batch.column(1))
                    for lo, hi in blocks(offsets, 1 << 18):
                        part, off = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                        row, pos, h, g = windows(part, off, width)
                        hit = seen.repeated(h)
                        parts.append(((row[hit] + known).astype(np.int32), pos[hit].astype(np.int32), h[hit], (g[hit] >> np.uint64(32)).astype(np.uint32)))
                        ids_of.append(ids[lo:hi])
                        n, known = n + len(parts[-1][0]), known + hi - lo
                        if n > FLUSH:
                            yield from local(parts, ids_of)
                            parts, ids_of, n, known = [], [], 0, 0
                if parts:
                    yield from local(parts, ids_of)

            def local(parts, ids_of):
                row, pos, h, g = (np.concatenate(x) for x in zip(*parts, strict=True))
                ids = np.concatenate(ids_of)
                first, again = settle(ids[row], pos, h, g)
                yield from decided_rows(ids[row[again]], pos[again], np.ones(len(again), np.int64))
                row, pos, h, g = row[first], pos[first], h[first], g[first]
                for s, at in split_by((h >> np.uint64(32)).astype(np.int64) % slices, slices):
                    here, number = np.unique(row[at], return_inverse=True)
                    yield s, pack(h[at], g[at], ids[here], narrow(number), narrow(pos[at]))

            yield from packed_batches(rows(), ["slice", "blob"], [pa.int32(), pa.binary()])

        return run

    def settle(doc, pos, h, g):
        """Row numbers of each group's first occurrence, and of the others."""
        order = np.argsort(h, kind="stable")
        new = np.ones(len(order) + 1, bool)
        new[1:-1] = h[order[1:]] != h[order[:-1]]
        alone = new[1:] & new[:-1]
        one, order = order[alone], order[~alone]
        order = order[np.lexsort((pos[order], doc[order], g[order], h[order]))]
        d, p, x, y = doc[order], pos[order], h[order], g[order]
        first = np.ones(len(order), bool)
        first[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
        head = np.flatnonzero(first)[np.cumsum(first) - 1] if len(order) else order
        later = (d != d[head]) | (p != p[head])
        return np.concatenate([one, order[first]]), order[later]

    def decide(blobs):
        parts = [unpack(b) for b in blobs]
        h, g, pos = (np.concatenate([p[i] for p in parts]) for i in (0, 1, 4))
        doc = np.concatenate([ids[number] for _, _, ids, number, _ in parts])
        _, again = settle(doc, pos, h, g)
        return [(doc[again], pos[again].astype(np.int32), np.ones(len(again), np.int32))]

    def finish(left, runs_of):
        data, offsets = text_bytes(left.column("_text"))
        starts, ends, at = word_spans(data, offsets)
        raw, kept, removed = data.tobytes(), [], []
        for i in range(left.num_rows):
            s, e, (start, count) = starts[at[i] : at[i + 1]], ends[at[i] : at[i + 1]], runs_of(i)
            gone = covered(len(s), start, count, width)
            removed.append(int(gone.sum()))
            kept.append(b" ".join(raw[a:b] for a, b in zip(s[~gone].tolist(), e[~gone].tolist(), strict=True)))
        columns = [original_ids(left.column("_id")), pa.array(kept, pa.binary()).cast(pa.string()), pa.array(np.diff(at), pa.int64()), pa.array(removed, pa.int64()), *[left.column(f"_c{i}") for i in range(len(carry))]]
        return pa.table(columns, names=[id_col, text_col, "n_words", "n_removed", *names])

    names, kinds = carried(base, carry, [id_col, text_col, "n_words", "n_removed"])
    return removal(base, find, decide, finish, f"`{id_col}` long, `{text_col}` string, n_words long, n_removed long{kinds}", total)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_substrings(read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


#: The same in SQL: every window by its text, the least (doc_id, place) first, words of later windows gone.
ORACLE = r"""
with d as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') w from documents),
win as (select doc_id, unnest(list_transform(range(1, len(w) - 18), lambda i: {'p': i, 'k': array_to_string(w[i:i + 19], ' ')})) x from d),
firsts as (select x.k k, min({'d': doc_id, 'p': x.p}) f from win group by 1),
later as (select doc_id, x.p p from win join firsts on x.k = k where f.d <> doc_id or f.p <> x.p),
gone as (select distinct doc_id, p + j i from later, (select unnest(range(20)) j)),
words as (select doc_id, unnest(range(1, len(w) + 1)) i, unnest(w) t from d),
kept as (select doc_id, string_agg(t, ' ' order by i) s, count(*) n from words anti join gone using (doc_id, i) group by 1)
select d.doc_id, len(w)::bigint n_words, (len(w) - coalesce(n, 0))::bigint n_removed, sha256(coalesce(s, '')) kept_sha256
from d left join kept using (doc_id)
"""
