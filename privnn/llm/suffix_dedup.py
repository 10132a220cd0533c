"""Removal of byte strings that occur earlier, by interval expansion on a Burrows-Wheeler transform.

A string of 100 bytes holds a run of 24 bytes of least hash, its anchor, and every occurrence of the string has the same
anchor at the same place. A count-min sketch tells which anchors may occur twice; only the strings around those are
shuffled, to the slice of their anchor, with their bytes. Each slice then holds every occurrence of its strings and is
settled alone: identical stretches are collapsed, the rest is sorted, its Burrows-Wheeler transform is extended backward,
breadth first, and the boundaries found before the threshold cut the suffixes into classes of equal strings.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sketch
from .common import MASK64, Rolling, blocks, join_packed, narrow, pack, packed_batches, ranges, read, split_by, text_bytes
from .repeats import carried, covered, decided_rows, keyed, original_ids, removal, size_of

ANCHOR = 24
_GRAMS, _STRETCH = Rolling(0x9E3779B97F4A7C15, 11), Rolling(0xA24BAED4963EE407, 12)
_LOW = 28  # bits of a position in the comparison of anchors
PIECE = 1 << 27  # bytes of a text whose anchors are sought at once, so positions stay below 2^_LOW


def anchors(data: np.ndarray, offsets: np.ndarray, width: int):
    """(row, first start, number of starts, hash) of the runs of windows of ``width`` bytes that share an anchor."""
    gram = min(ANCHOR, width)
    n = len(data)
    if n > PIECE + width and len(offsets) == 2:
        found = []
        for lo in range(0, n - width + 1, PIECE):
            part = data[lo : lo + PIECE + width - 1]
            row, start, count, h = anchors(part, np.array([0, len(part)]), width)
            found.append((row, start + lo, count, h))
        return tuple(np.concatenate(x) for x in zip(*found, strict=True))
    if n < width:
        e = np.zeros(0, np.int64)
        return e, e, e, e.astype(np.uint64)
    h = _GRAMS.grams(_GRAMS.prefix(data), gram)
    low = h & np.uint64(MASK64 >> _LOW << _LOW)
    low |= np.arange(len(h), dtype=np.uint64)
    reach, span = width - gram + 1, 1
    while span * 2 <= reach:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    if span < reach:
        low = np.minimum(low[: len(low) - (reach - span)], low[reach - span :])
    # a window that crosses a row's end is none; a run of windows ends where the anchor or the row does
    place = (low & np.uint64((1 << _LOW) - 1)).astype(np.int32)
    ends = np.maximum(offsets[1:] - width + 1, offsets[:-1])
    change = np.zeros(len(place) + 1, bool)
    change[1:-1] = place[1:] != place[:-1]
    change[np.minimum(offsets, len(place))] = True
    change[np.minimum(ends, len(place))] = True
    head = np.flatnonzero(change)
    if len(head) < 2:
        e = np.zeros(0, np.int64)
        return e, e, e, e.astype(np.uint64)
    row = np.searchsorted(offsets, head[:-1], "right") - 1
    real = head[:-1] < ends[np.minimum(row, len(ends) - 1)]
    start, count, row = head[:-1][real], np.diff(head)[real], row[real]
    return row, start, count, h[place[start]]


def equal_runs(data: np.ndarray, start: np.ndarray, size: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Whether the bytes of runs x and y are the same, in blocks of pairs; runs are not empty."""
    out = size[x] == size[y]
    todo = np.flatnonzero(out & (x != y))
    for lo in range(0, len(todo), 4096):
        at = todo[lo : lo + 4096]
        n = size[x[at]]
        differ = data[ranges(start[x[at]], n)] != data[ranges(start[y[at]], n)]
        out[at] = ~np.logical_or.reduceat(differ, np.cumsum(n) - n)
    return out


def suffix_order(text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of ``text`` (symbols 0 to 256, cyclic) by their first ``depth`` symbols or more; and the 7-symbol keys."""
    n = len(text)
    wide = np.concatenate([text, np.resize(text, 7)])
    key = wide[:-1] << 9 | wide[1:]
    key = key[:-2] << 18 | key[2:]
    key = (key[: n] << 27) | (key[4 : n + 4] >> 9)
    order = np.argsort(key)
    k = key[order]
    start = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
    sizes = np.diff(start, append=n)
    rank = np.empty(n, np.int64)
    rank[order] = np.repeat(start, sizes)
    span, open_ = 7, ranges(start[sizes > 1], sizes[sizes > 1])
    while span < depth and len(open_):
        at = order[open_]
        after = at + span
        after[after >= n] -= n
        both = rank[at] * n + rank[after % n if span > n else after]
        by = np.argsort(both)
        order[open_] = at = at[by]
        both = both[by]
        new = np.ones(len(at), bool)
        new[1:] = both[1:] != both[:-1]
        head = np.flatnonzero(new)
        sizes = np.diff(head, append=len(at))
        rank[at] = np.repeat(open_[head], sizes)
        open_ = open_[np.repeat(sizes > 1, sizes)]
        span *= 2
    return order, key


def bounded_lcp(text: np.ndarray, order: np.ndarray, key: np.ndarray, depth: int) -> np.ndarray:
    """Common prefix of each suffix with the one before it where that is under ``depth``, else -1.

    Prefixes of under ``seed`` symbols are read off the keys. From there on the intervals of length l whose right end
    was found at length l - 1 are extended backward through the transform by every symbol before them; an extension
    whose right end is still open closes it with value l and goes on. Values come in increasing order, up to ``depth``.
    """
    n = len(text)
    seed = 14 if 14 <= depth and n > 14 else 7
    lcp = np.full(n + 1, -1, np.int16)
    lcp[0] = lcp[n] = 0
    k, open_ = key[order], np.arange(1, n)
    differ = k[1:] ^ k[:-1]
    for base in range(0, seed, 7):
        if base:
            x, y = order[open_ - 1] + base, order[open_] + base
            differ = key[np.where(x < n, x, x - n)] ^ key[np.where(y < n, y, y - n)]
        for i in range(7):
            now = differ >> np.int64(9 * (6 - i)) != 0
            lcp[open_[now]] = base + i
            open_, differ = open_[~now], differ[~now]
    before = text[order - 1]
    back = np.empty(n, np.int64)
    back[np.argsort(before.astype(np.uint16), kind="stable")] = np.arange(n)
    bounds = np.flatnonzero(lcp >= 0)
    right = bounds[1:]
    last = (lcp[right] == seed - 1) & (right < n)
    lo, hi = bounds[:-1][last], right[last]
    owner, tag = np.full(n + 2, -1, np.int64), 0
    length = seed
    while len(lo) and length < depth:
        sizes = hi - lo
        inside = ranges(lo, sizes)
        own = tag + np.repeat(np.arange(len(lo)), sizes)
        tag += len(lo)
        to = back[inside]
        # an interval and a symbol make one run of targets; it ends where the owner or the symbol changes
        mine = own * 257 + before[inside]
        owner[to + 1] = mine
        lefts, rights = np.sort(to[owner[to] != mine]), np.sort(to[owner[to + 2] != mine])
        ends = rights + 1
        new = lcp[ends] < 0
        lo, hi = lefts[new], ends[new]
        lcp[hi] = length
        length += 1
    return lcp[:n]


def equal_strings(text: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes in order, and the class of each: equal while the first ``width`` symbols are."""
    order, key = suffix_order(text, width)
    return order, np.cumsum(bounded_lcp(text, order, key, width) >= 0)


def earliest(stretches: list[bytes], owner: np.ndarray, first: np.ndarray, count: np.ndarray, width: int):
    """(owner, start) of the windows of these distinct stretches that equal an earlier one."""
    sizes = np.array([len(x) for x in stretches], np.int64)
    text = np.zeros(int(sizes.sum()) + len(stretches), np.int64)
    begin = np.cumsum(sizes + 1) - sizes - 1
    at = ranges(begin, sizes)
    text[at] = np.frombuffer(b"".join(stretches), np.uint8).astype(np.int64) + 1
    order, group = equal_strings(text, width)
    which = np.repeat(np.arange(len(sizes)), sizes + 1)[order]
    within = order - begin[which]
    real = within < count[which]
    which, within, group = which[real], within[real], group[real]
    doc, pos = owner[which], first[which] + within
    head = np.ones(len(group), bool)
    head[1:] = group[1:] != group[:-1]
    number = np.cumsum(head) - 1
    several = np.bincount(number)[number] > 1
    doc, pos, number = doc[several], pos[several], number[several]
    by = np.lexsort((pos, doc, number))
    doc, pos, number = doc[by], pos[by], number[by]
    head = np.ones(len(number), bool)
    head[1:] = number[1:] != number[:-1]
    lead = np.flatnonzero(head)[np.cumsum(head) - 1] if len(head) else np.zeros(0, np.int64)
    later = (doc != doc[lead]) | (pos != pos[lead])
    return doc[later], pos[later]


def dedup_suffixes(docs: DataFrame, width: int = 100, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, batch_bytes: int = 800_000) -> DataFrame:
    """Remove every byte covered by a string of ``width`` bytes that also starts earlier.

    Earlier means a smaller id, or the same document and an earlier start; strings are judged on the input and never
    cross documents. Returns id, kept (binary), n_bytes, n_removed, n_spans and the carried columns.

    Null and empty texts have no bytes; texts shorter than ``width`` are kept whole; null ids sort first and come back
    null; rows that share an id are judged as one document; texts of any length are read whole, in pieces that overlap by
    a string. A carried column that is named like a result comes back with ``_in`` appended; other columns are not read.
    An empty table gives an empty result.
    """
    carry = carry or []
    base = keyed(docs, id_col, text_col, carry)
    total = size_of(base)
    bound = sketch.build(base.select("_text"), lambda d, o: anchors(d, o, width)[3], sketch.width_log2(total // 30))
    shared = docs.sparkSession.sparkContext.broadcast(bound)

    def find(slices):
        def run(batches):
            seen = sketch.Sketch(*shared.value)

            def rows():
                for batch in batches:
                    ids = batch.column(0).to_numpy()
                    data, offsets = text_bytes(batch.column(1))
                    for lo, hi in blocks(offsets, 1 << 20):
                        part, off = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                        found = []
                        for a, b in blocks(off, 1 << 18):
                            row, start, count, h = anchors(part[off[a] : off[b]], off[a : b + 1] - off[a], width)
                            hit = seen.repeated(h)
                            row, start, count, h = row[hit] + a, start[hit] + off[a], count[hit], h[hit]
                            found.append((row, start, count, h))
                        yield from local(part, off, ids[lo:hi], *(np.concatenate(x) for x in zip(*found, strict=True)))

            def local(part, off, ids, row, start, count, h):
                doc, pos, end = ids[row], start - off[row], start + count + width - 1
                same = np.zeros(len(row), np.uint64)
                if len(row):
                    same = _STRETCH.span(_STRETCH.prefix(part), start, end)
                order = np.lexsort((pos, doc, same))
                first = np.ones(len(order), bool)
                first[1:] = same[order[1:]] != same[order[:-1]]
                head = order[np.flatnonzero(first)[np.cumsum(first) - 1]] if len(order) else order
                first |= ~equal_runs(part, start, end - start, order, head)
                later = order[~first & ((doc[order] != doc[head]) | (pos[order] != pos[head]))]
                yield from decided_rows(doc[later], pos[later], count[later])
                lead = order[first]
                for s, at in split_by((h[lead] >> np.uint64(32)).astype(np.int64) % slices, slices):
                    x = lead[at]
                    size = end[x] - start[x]
                    yield s, pack(h[x], doc[x], narrow(pos[x]), narrow(count[x]), narrow(size), part[ranges(start[x], size)])

            yield from packed_batches(rows(), ["slice", "blob"], [pa.int32(), pa.binary()])

        return run

    def decide(blobs):
        h, doc, pos, count, size, raw = join_packed(blobs)
        begin = np.cumsum(size.astype(np.int64)) - size
        order, raw = np.argsort(h, kind="stable"), raw.tobytes()
        out, held, volume, last = [], {}, 0, None

        def settle(held):
            members = [(text, np.array(rows)) for text, rows in held.items()]
            lead = []
            for _, rows in members:
                if len(rows) > 1:
                    rows = rows[np.lexsort((pos[rows], doc[rows]))]
                    rest = rows[1:][(doc[rows[1:]] != doc[rows[0]]) | (pos[rows[1:]] != pos[rows[0]])]
                    out.append((doc[rest], pos[rest], count[rest].astype(np.int32)))
                lead.append(rows[0])
            lead = np.array(lead)
            d, p = earliest([t for t, _ in members], doc[lead], pos[lead].astype(np.int64), count[lead].astype(np.int64), width)
            out.append((d, p.astype(np.int32), np.ones(len(d), np.int32)))

        for i, anchor, a, n in zip(order.tolist(), h[order].tolist(), begin[order].tolist(), size[order].tolist(), strict=True):
            if anchor != last and volume >= batch_bytes:
                settle(held)
                held, volume = {}, 0
            last = anchor
            text = raw[a : a + n]
            if text in held:
                held[text].append(i)
            else:
                held[text] = [i]
                volume += n
        if held:
            settle(held)
        return out

    def finish(left, runs_of):
        data, offsets = text_bytes(left.column("_text"))
        kept, removed, spans = [], [], []
        for i in range(left.num_rows):
            mine, (start, count) = data[offsets[i] : offsets[i + 1]], runs_of(i)
            if not len(start):
                kept.append(mine.tobytes())
                removed.append(0)
                spans.append(0)
                continue
            gone = covered(len(mine), start, count, width)
            removed.append(int(gone.sum()))
            spans.append(int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum()))
            kept.append(mine[~gone].tobytes())
        columns = [original_ids(left.column("_id")), pa.array(kept, pa.binary()), pa.array(np.diff(offsets), pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), *[left.column(f"_c{i}") for i in range(len(carry))]]
        return pa.table(columns, names=[id_col, "kept", "n_bytes", "n_removed", "n_spans", *names])

    names, kinds = carried(base, carry, [id_col, "kept", "n_bytes", "n_removed", "n_spans"])
    return removal(base, find, decide, finish, f"`{id_col}` long, kept binary, n_bytes long, n_removed long, n_spans long{kinds}", total)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_suffixes(read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
