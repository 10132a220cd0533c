"""SimHash near-duplicates, joined on Golay-code keys of fingerprint segments and verified.

A fingerprint of 64 bits is cut into four segments of 16, taken in two pairs. If two fingerprints differ in at most five
bits, one of the pairs holds at most two of them, so each of its segments shares a Golay key (golay.py). Joining on the
two keys of each pair of segments therefore loses no link; candidates are verified bit by bit.

Near-duplicates by shingle similarity start from the same keys, verify on the shingle sets, and add an exact join for the
pairs whose fingerprints lie further apart.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import golay, sketch
from .common import blocks, checkpoint, components, forest, lean, mix, narrow, pack, packed_batches, ranges, read, rebalanced, split_by, stored, text_bytes, to_slices, unpack
from .substring_dedup import windows, word_spans

SEED = 42
RADIUS = 5  # greatest distance at which every link is found
DENSE = 20_000  # members of a key from which its members are divided again by exact blocks
POINT_BYTES = 1_600  # what a fingerprint weighs in text when slices are cut


def shingles(text: bytes, words: int) -> list[bytes]:
    """All runs of ``words`` words, lower-cased in A-Z, repeats included; the whole if there are fewer; [] if none."""
    found = text.lower().split()
    if not found:
        return []
    joined = b" ".join(found)
    if len(found) <= words:
        return [joined]
    ends = np.cumsum([len(w) + 1 for w in found])
    starts = (ends - [len(w) + 1 for w in found])[: len(found) - words + 1].tolist()
    return [joined[a:b] for a, b in zip(starts, (ends[words - 1 :] - 1).tolist(), strict=True)]


def fold(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Per document, the bits that are set in over half of its hashes; zero where it has none."""
    out = np.zeros(len(counts), np.uint64)
    has = np.flatnonzero(counts)
    if len(has):
        bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        at = np.cumsum(counts[has]) - counts[has]
        votes = np.add.reduceat(bits, at, axis=0, dtype=np.int32)
        out[has] = np.packbits(2 * votes > counts[has][:, None], axis=1, bitorder="little").view(np.uint64).ravel()
    return out


def fingerprints(docs: DataFrame, words: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and f, the fingerprint by XXH64 under SEED. Null and empty texts give zero."""

    def run(batches):
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1).to_pylist()
            hashes, counts, done, out = [], [], 0, []
            for t in texts:
                found = shingles((t or "").encode(), words)
                counts.append(len(found))
                hashes.extend([xxhash.xxh64_intdigest(x, SEED) for x in found])
                if len(hashes) > 40_000:
                    out.append(fold(np.array(hashes, np.uint64), np.array(counts[done:], np.int64)))
                    hashes, done = [], len(counts)
            out.append(fold(np.array(hashes, np.uint64), np.array(counts[done:], np.int64)))
            yield pa.RecordBatch.from_arrays([ids, pa.array(np.concatenate(out).view(np.int64))], [id_col, "f"])

    return docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col)).mapInArrow(lean(run), f"`{id_col}` long, f long")


def keys_of(f: np.ndarray):
    """(row, key) for either pair of segments and every pair of their Golay keys; 24 bits of key, then the pair's number."""
    table, counts = golay.segment_keys(16)
    parts = [((f >> np.uint64(16 * i)) & np.uint64(0xFFFF)).astype(np.int64) for i in range(4)]
    for number, (i, j) in enumerate(((0, 1), (2, 3))):
        a, b = counts[parts[i]], counts[parts[j]]
        row = np.repeat(np.arange(len(a)), a * b)
        inner = np.arange(len(row)) - np.repeat(np.cumsum(a * b) - a * b, a * b)
        key = table[parts[i][row], inner // b[row]] << 12 | table[parts[j][row], inner % b[row]]
        yield row, number << 24 | key


def close_pairs(key: np.ndarray, f: np.ndarray, radius: int):
    """Pairs of row numbers with equal keys and at most ``radius`` differing bits, in blocks; ``key`` is sorted.

    A key with over DENSE members is divided by each of radius + 1 blocks of its fingerprints: one block is equal.
    """
    size = np.diff(np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]])))
    dense = np.repeat(size, size) > DENSE
    if dense.any():
        at = np.flatnonzero(dense)
        wide = 64 // (radius + 1)
        for b in range(radius + 1):
            part = (f[at] >> np.uint64(b * wide)) & np.uint64((1 << wide) - 1)
            sub = mix(mix(part) ^ key[at].astype(np.uint64))
            order = np.argsort(sub, kind="stable")
            yield from _shifts(sub[order], f, at[order], radius)
        rest = np.flatnonzero(~dense)
        yield from _shifts(key[rest], f, rest, radius)
    else:
        yield from _shifts(key, f, np.arange(len(key)), radius)


def _shifts(key, f, at, radius):
    left = np.arange(len(key))
    step = 1
    while len(left):
        left = left[left + step < len(key)]
        left = left[key[left] == key[left + step]]
        x, y = at[left], at[left + step]
        near = np.bitwise_count(f[x] ^ f[y]) <= radius
        if near.any():
            yield x[near], y[near]
        step += 1


def links(points: DataFrame, radius: int, total: int, nearest: bool = False) -> DataFrame:
    """Edges (v, r) between the points (id, f), ``total`` of them, at most ``radius`` bits apart.

    They are a forest by task, whose edges may join points further apart than that; with ``nearest`` each is a link: that
    of a point to the nearest of lower id, one a point.
    """
    slices = rebalanced(points.sparkSession, total * POINT_BYTES)

    def spread(batches):
        def rows():
            for batch in batches:
                ids, prints = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64)
                for lo in range(0, len(ids), 8192):
                    own, f = ids[lo : lo + 8192], prints[lo : lo + 8192]
                    row, key = (np.concatenate(x) for x in zip(*keys_of(f), strict=True))
                    slot = (mix(key.astype(np.uint64)) % np.uint64(slices)).astype(np.int64)
                    for s, at in split_by(slot, slices):
                        # a point with several keys in a slice is sent there once
                        here, number = np.unique(row[at], return_inverse=True)
                        yield s, pack(key[at].astype(np.uint32), narrow(number), own[here], f[here])

        yield from packed_batches(rows(), ["slice", "blob"], [pa.int32(), pa.binary()])

    def meet(batches):
        keys, rows, table, n = [], [], [], 0
        for batch in batches:
            for blob in batch.column(1).to_pylist():
                k, r, *own = unpack(blob)
                keys.append(k)
                rows.append(r.astype(np.int32) + np.int32(n))
                table.append(own)
                n += len(own[0])
        if not n:
            return
        key, row = np.concatenate(keys), np.concatenate(rows)
        ids, f = (np.concatenate(c) for c in zip(*table, strict=True))
        del keys, rows, table
        order = np.argsort(key, kind="stable")
        key = key[order]
        same = key[1:] == key[:-1]
        shared = np.zeros(len(key), bool)  # keys of one point alone link nothing
        shared[1:] |= same
        shared[:-1] |= same
        key, row = key[shared], row[order[shared]]
        del order, same, shared
        ids, f = ids[row], f[row]
        found, n = [], 0

        def out():
            a, b = (np.concatenate(x) for x in zip(*found, strict=True))
            if not nearest:
                a, b = forest(a, b)
                return a[a != b], b[a != b], np.zeros((a != b).sum(), np.int32)
            d, a, b = np.bitwise_count(f[a] ^ f[b]), np.maximum(ids[a], ids[b]), np.minimum(ids[a], ids[b])
            order = np.lexsort((b, d, a))
            a, b, d = a[order], b[order], d[order]
            first = np.ones(len(a), bool)
            first[1:] = a[1:] != a[:-1]
            return a[first], b[first], d[first]

        def batch_of(a, b, d):
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(d.astype(np.int32), pa.int32())], ["v", "r", "d"])

        for x, y in close_pairs(key, f, radius):
            found.append((x, y) if nearest else (ids[x], ids[y]))
            n += len(x)
            if n > 1_000_000:
                if nearest:
                    yield batch_of(*out())
                    found, n = [], 0
                else:
                    found = [out()[:2]]
                    n = len(found[0][0])
        if found:
            yield batch_of(*out())

    kinds = "v long, r long, d int"
    spreading = points.select("id", "f").repartition(max(1, slices // 8), "id").mapInArrow(lean(spread), "slice int, blob binary")
    found = to_slices(spreading, slices).mapInArrow(lean(meet), kinds)
    if not nearest:
        return found.select("v", "r")
    return found.groupBy("v").agg(F.min(F.struct("d", "r")).alias("o")).select("v", "o.r")


def simhash_components(docs: DataFrame, words: int = 4, radius: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, fingerprint (16 hex digits) and component_id, the least id reachable by links of at most ``radius`` bits.

    ``radius`` is at most RADIUS, the most for which every link is found. Null and empty texts have fingerprint zero and
    link like any other; rows with a null id keep a fingerprint and belong to no component; repeated ids count once; texts
    of any length are read whole, one at a time; other columns, whatever their names, are not read. An empty table gives
    an empty result. Texts of equal fingerprint are collapsed before any key is made.
    """
    if not 0 <= radius <= RADIUS:
        raise ValueError(f"radius must be 0 to {RADIUS}")
    prints = checkpoint(fingerprints(docs, words, id_col, text_col).withColumnRenamed(id_col, "_id"))
    points = checkpoint(prints.where("_id is not null").groupBy("f").agg(F.min("_id").alias("id")))
    found = components(links(points, radius, points.count()))
    named = points.join(found.withColumnRenamed("v", "id"), "id", "left").select("f", F.coalesce("component", "id").alias("component_id"))
    out = prints.join(named, "f", "left")
    return out.select(F.col("_id").alias(id_col), F.lower(F.lpad(F.hex("f"), 16, "0")).alias("fingerprint"), F.when(F.col("_id").isNotNull(), F.col("component_id")).alias("component_id"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(read(spark, sf_dir, "documents"))


# --- near-duplicate documents by shingle similarity ------------------------------------------------

CROWD = 16  # members of a key from which pairs already joined by verified chains are not verified again
LOOK = 8  # greatest distance of fingerprints that are verified first
IDS = 1_000_000  # ids or keys of texts that are broadcast, so that the texts need not move
LIVE_KEYS = 4_000_000  # keys of crowds that are broadcast
CELLS = 64  # cells of the histograms that bound what two sets share


def distinct_shingles(data: np.ndarray, offsets: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the distinct shingles of each row, sorted; a row without words has the one hash zero."""
    low = data | ((data >= 65) & (data <= 90)).astype(np.uint8) << 5
    counts = np.diff(word_spans(low, offsets)[2])
    rows, hashes = [np.flatnonzero(counts == 0)], [np.zeros((counts == 0).sum(), np.uint64)]
    for n in range(1, words + 1):
        mine = np.flatnonzero(counts == n if n < words else counts >= words)
        if len(mine):
            part = low if len(mine) == len(counts) else low[ranges(offsets[mine], np.diff(offsets)[mine])]
            row, _, h = windows(part, np.concatenate([[0], np.cumsum(np.diff(offsets)[mine])]), n, 1)
            rows.append(mine[row])
            hashes.append(h)
    row, h = np.concatenate(rows), np.concatenate(hashes)
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (h[1:] != h[:-1])
    return row[new], h[new]


def prefix_keys(row: np.ndarray, h: np.ndarray, repeated: np.ndarray, similarity: float) -> np.ndarray:
    """Places of the hashes that meet: the repeated ones in a row's prefix, in the order not repeated, then by hash.

    Sets of at least that similarity share ``similarity`` of the larger, so in any one order their prefixes of
    n - ceil(similarity n) + 1 meet; a hash found once in the whole input meets nothing.
    """
    order = np.lexsort((h, repeated, row))
    size = np.bincount(row)[row[order]]
    rank = np.arange(len(row)) - np.searchsorted(row, row[order])
    return order[(rank <= size - np.ceil(similarity * size - 1e-9)) & repeated[order]]


def _slices_of(docs: DataFrame, seen, words: int, similarity: float, slices: int, own, keys=None) -> DataFrame:
    """(slice, blob) of docs (id, t, ..): prefix keys, the point of each, and what ``own`` tells of these points.

    A point with several keys in a slice is sent there once. ``keys``, where given, are the only ones that matter, sorted,
    with the least member of each: keys of one group of texts mostly share it, so they go to one slice together.
    """

    def spread(batches):
        repeated = sketch.Sketch(*seen.value).repeated

        def rows():
            for batch in batches:
                data, offsets = text_bytes(batch.column(1))
                for lo, hi in blocks(offsets, 1 << 18):
                    row, h = distinct_shingles(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], words)
                    at = prefix_keys(row, h, repeated(h) | (h == 0), similarity)
                    dealt = h[at]
                    if keys is not None:
                        known, least = keys.value
                        at = at[np.isin(dealt, known)]
                        dealt = least[np.searchsorted(known, h[at])].view(np.uint64)
                    heads = np.searchsorted(row, np.arange(hi - lo + 1))
                    slot = (mix(dealt) % np.uint64(slices)).astype(np.int64)
                    for s, mine in split_by(slot, slices):
                        here, number = np.unique(row[at[mine]], return_inverse=True)
                        yield s, pack(h[at[mine]], narrow(number), *own(batch.slice(lo, hi - lo), h, heads, here))

        yield from packed_batches(rows(), ["slice", "blob"], [pa.int32(), pa.binary()])

    return to_slices(docs.mapInArrow(lean(spread), "slice int, blob binary"), slices)


def _gathered(batches):
    """(keys, sorted; the point of each; where each key begins; what there is of the points) of a task; None without rows."""
    keys, numbers, table, n = [], [], [], 0
    for batch in batches:
        for blob in batch.column(1).to_pylist():
            k, r, *points = unpack(blob)
            keys.append(k)
            numbers.append(r.astype(np.int32) + np.int32(n))
            table.append(points)
            n += len(points[0])
    if not n:
        return None
    key, row = np.concatenate(keys), np.concatenate(numbers)
    points = [np.concatenate(c) for c in zip(*table, strict=True)]
    order = np.lexsort((row, key))
    key, row = key[order], row[order]
    return key, row, np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]])), points


def _edges_of(a, b, null=False):
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.nulls(len(a), pa.int64()) if null else pa.array(b, pa.int64())], ["v", "r"])


def _candidates(docs: DataFrame, seen, words: int, similarity: float, slices: int) -> DataFrame:
    """Pairs (v, r) of docs (id, t) that share a key and may reach the similarity; (id, null) names members of a crowd.

    Keys of more than CROWD members give chains of neighbours by least hashes; _crossed does the rest of them.
    """

    def own(batch, h, heads, here):
        least = np.minimum.reduceat(mix(h), heads[:-1])
        return batch.column(0).to_numpy()[here], np.diff(heads)[here].astype(np.int32), h[heads[here]], least[here]

    def meet(batches):
        held = _gathered(batches)
        if held is None:
            return
        key, row, bounds, (ids, size, least, other) = held
        many = np.diff(bounds)
        found, n = [], 0

        def both():
            x, y = (np.concatenate(c) for c in zip(*found, strict=True))
            low, high = np.minimum(ids[x], ids[y]), np.maximum(ids[x], ids[y])
            order = np.lexsort((high, low))
            low, high = low[order], high[order]
            new = np.ones(len(low), bool)
            new[1:] = (low[1:] != low[:-1]) | (high[1:] != high[:-1])
            return _edges_of(low[new], high[new])

        for x, y in _meeting(key, bounds, many, row, size, least, other):
            ok = (np.minimum(size[x], size[y]) >= similarity * np.maximum(size[x], size[y]) - 1e-9) & (ids[x] != ids[y])
            found.append((x[ok], y[ok]))
            n += len(found[-1][0])
            if n > 500_000:
                yield both()
                found, n = [], 0
        if found:
            yield both()
        if (many > CROWD).any():
            members = np.unique(ids[row[np.repeat(many, many) > CROWD]])
            yield _edges_of(members, None, True)

    def _meeting(key, bounds, many, row, size, least, other):
        few = np.repeat(many, many) <= CROWD
        k, at, step = key[few], row[few], 1
        left = np.arange(len(k))
        while len(left):
            left = left[left + step < len(k)]
            left = left[k[left] == k[left + step]]
            yield at[left], at[left + step]
            step += 1
        for i in np.flatnonzero(many > CROWD):
            at = row[bounds[i] : bounds[i + 1]]
            for order in ((size[at], other[at], least[at]), (size[at], least[at], other[at]), (least[at], size[at])):
                chain = at[np.lexsort(order)]
                yield chain[:-1], chain[1:]

    return _slices_of(docs.select("id", "t"), seen, words, similarity, slices, own).mapInArrow(lean(meet), "v long, r long")


def _crossed(docs: DataFrame, seen, words: int, similarity: float, slices: int) -> DataFrame:
    """Links (v, r) that join all components that are to be joined of docs (id, t, c), the members of crowds.

    Keys whose members are one component already join nothing, and are told first from keys and components alone. Of the
    others the sets themselves come to the key: pairs of different components are verified there, the components of a task
    are joined as links are found, and what leaves it are links that join two, never candidates.
    """
    spark = docs.sparkSession

    def parts(batch, h, heads, here):
        return batch.column(0).to_numpy()[here], batch.column(2).to_numpy()[here]

    def mixed(batches):
        held = _gathered(batches)
        if held is not None:
            key, row, bounds, (ids, part) = held
            part, at = part[row], bounds[:-1]
            differ = np.maximum.reduceat(part, at) != np.minimum.reduceat(part, at)
            chosen = differ & (np.diff(bounds) > CROWD)
            least = np.minimum.reduceat(ids[row], at)[chosen]
            yield pa.RecordBatch.from_arrays([pa.array(key[at[chosen]].view(np.int64), pa.int64()), pa.array(least, pa.int64())], ["key", "least"])

    few = checkpoint(_slices_of(docs.select("id", "t", "c"), seen, words, similarity, slices, parts).mapInArrow(lean(mixed), "key long, least long"))
    keys = None
    if few.count() <= LIVE_KEYS:
        told = few.toArrow()
        known, least = (told.column(c).to_numpy() for c in ("key", "least"))
        order = np.argsort(known.view(np.uint64))
        keys = spark.sparkContext.broadcast((known.view(np.uint64)[order], least[order]))

    def own(batch, h, heads, here):
        size = np.diff(heads)[here]
        return batch.column(0).to_numpy()[here], batch.column(2).to_numpy()[here], size.astype(np.int32), h[ranges(heads[here], size)]

    def meet(batches):
        held = _gathered(batches)
        if held is None:
            return
        _, row, bounds, (ids, part, size, sets) = held
        ends = np.cumsum(size.astype(np.int64))
        heads, part = ends - size, part.copy()
        cells = np.bincount(np.repeat(np.arange(len(size)), size) * CELLS + (sets >> np.uint64(58)).astype(np.int64), minlength=len(size) * CELLS).astype(np.int32).reshape(-1, CELLS)
        failed: dict[int, np.ndarray] = {}
        v, r = [], []
        for i in np.flatnonzero(np.diff(bounds) > CROWD):
            at = row[bounds[i] : bounds[i + 1]]
            at = at[np.argsort(size[at], kind="stable")]
            sizes = size[at]
            if (part[at] == part[at[0]]).all():
                continue
            for lo in range(len(at) - 1):
                # by size: partners of a set end at 1 / similarity of its size
                x, end = at[lo], np.searchsorted(sizes, sizes[lo] / similarity + 1e-6, "right")
                to = at[lo + 1 : end]
                to = to[part[to] != part[x]]
                if x in failed and len(to):
                    to = to[~np.isin(to, failed[x])]
                mine, missed = sets[heads[x] : ends[x]], []
                for a in range(0, len(to), 1024):
                    y = to[a : a + 1024]
                    y = y[part[y] != part[x]]
                    shared = np.minimum(cells[y], cells[x]).sum(axis=1)
                    y = y[shared >= similarity * (size[y] + size[x] - shared) - 1e-9]
                    if not len(y):
                        continue
                    other = sets[ranges(heads[y], size[y])]
                    hit = mine[np.minimum(np.searchsorted(mine, other), len(mine) - 1)] == other
                    both = np.add.reduceat(hit.astype(np.int64), np.cumsum(size[y]) - size[y])
                    near = both >= similarity * (size[y] + size[x] - both) - 1e-9
                    missed.append(y[~near])
                    for z in y[near]:
                        if part[z] != part[x]:
                            v.append(ids[x])
                            r.append(ids[z])
                            part[part == part[z]] = part[x]
                if missed:
                    failed[x] = np.concatenate([*missed, failed[x]] if x in failed else missed)
        yield _edges_of(np.array(v, np.int64), np.array(r, np.int64))

    return _slices_of(docs.select("id", "t", "c"), seen, words, similarity, slices, own, keys).mapInArrow(lean(meet), "v long, r long")


def shingle_prints(docs: DataFrame, words: int) -> DataFrame:
    """(id, f): fingerprints of the distinct shingles of docs (id, t)."""

    def run(batches):
        for batch in batches:
            data, offsets = text_bytes(batch.column(1))
            out = []
            for lo, hi in blocks(offsets, 1 << 18):
                row, h = distinct_shingles(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], words)
                out.append(fold(h, np.bincount(row, minlength=hi - lo)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(out).view(np.int64) if out else np.zeros(0, np.int64))], ["id", "f"])

    return docs.select("id", "t").mapInArrow(lean(run), "id long, f long")


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """(id, s): sorted distinct 64-bit hashes of a document's shingles."""

    def run(batches):
        def rows():
            for batch in batches:
                ids, (data, offsets) = batch.column(0).to_pylist(), text_bytes(batch.column(1))
                for lo, hi in blocks(offsets, 1 << 18):
                    row, h = distinct_shingles(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], words)
                    ends = np.searchsorted(row, np.arange(hi - lo + 1))
                    for i in range(hi - lo):
                        yield ids[lo + i], h[ends[i] : ends[i + 1]].tobytes()

        yield from packed_batches(rows(), ["id", "s"], [pa.int64(), pa.binary()])

    return docs.select("id", "t").mapInArrow(lean(run), "id long, s binary")


def _bounded(few: DataFrame) -> DataFrame:
    """``few`` as a side that is broadcast while it is small enough, so that the other side does not move."""
    few = checkpoint(few)
    return F.broadcast(few) if few.count() <= IDS else few


def near_duplicate_components(docs: DataFrame, words: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, component): documents joined by chains of pairs whose shingle sets have a Jaccard similarity of at least that.

    Pairs come from SimHash first: fingerprints of the distinct shingles that share Golay keys and lie at most LOOK bits
    apart. The fingerprint alone would miss pairs, so an exact join follows: every pair at that similarity shares a
    shingle in the prefixes of its sets (prefix_keys), so all of them are found. Each pair is verified on the shingle sets
    unless verified chains join it already. Equal texts are collapsed first. Null ids are left out; a null text is empty;
    texts without words are one component; texts of any length are read whole; other columns are not read; an empty table
    gives an empty result.
    """
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("t")).where("id is not null")
    named = checkpoint(base.select("id", F.md5(F.col("t").cast("binary")).alias("k"), F.octet_length("t").alias("n")))
    least = checkpoint(named.groupBy("k").agg(F.min("id").alias("rep")))
    total = named.agg(F.sum("n")).first()[0] or 0
    slices = rebalanced(spark, total)
    copies = _bounded(named.join(least, "k").where("id <> rep").select("id", "k").distinct())
    with stored(base.withColumn("k", F.md5(F.col("t").cast("binary"))).join(copies, ["id", "k"], "left_anti").select("id", "t")) as one:
        found = _joined(one, words, similarity, total, slices)
    whole = named.join(least, "k").join(found.withColumnRenamed("v", "rep"), "rep", "left")
    return whole.select(F.col("id").alias(id_col), F.coalesce("component", "rep").alias("component")).distinct()


def _joined(one: DataFrame, words: int, similarity: float, total: int, slices: int) -> DataFrame:
    """Components (v, component) of the unique texts (id, t)."""

    def verify(batches):
        for batch in batches:
            v, r, a, b = (c.to_pylist() for c in batch.columns)
            keep = []
            for x, y in zip(a, b, strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= similarity * (len(x) + len(y) - both) - 1e-9)
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()), pa.array(r, pa.int64())], ["v", "r"]).filter(pa.array(keep, pa.bool_()))

    def verified(pairs: DataFrame) -> DataFrame:
        wanted = pairs.select(F.col("v").alias("id")).union(pairs.select("r")).distinct()
        sets = checkpoint(shingle_sets(one.join(_bounded(wanted), "id", "left_semi"), words))
        both = pairs.join(sets.select(F.col("id").alias("v"), F.col("s").alias("a")), "v").join(sets.select(F.col("id").alias("r"), F.col("s").alias("b")), "r").select("v", "r", "a", "b")
        return both.mapInArrow(lean(verify), "v long, r long")

    def across(pairs: DataFrame, found: DataFrame) -> DataFrame:
        """Pairs that no chain joins yet."""
        for end in ("v", "r"):
            pairs = pairs.join(found.select(F.col("v").alias(end), F.col("component").alias(f"of_{end}")), end, "left")
        return pairs.where(F.coalesce("of_v", "v") != F.coalesce("of_r", "r")).select("v", "r")

    prints = checkpoint(shingle_prints(one, words))
    points = checkpoint(prints.groupBy("f").agg(F.min("id").alias("id")))
    same = prints.join(points.withColumnRenamed("id", "r"), "f").where("id <> r").select(F.col("id").alias("v"), "r")
    pairs = checkpoint(links(points, LOOK, points.count(), nearest=True).unionByName(same))
    found = components(verified(pairs))

    # a prefix is a fifth of a set, so a sketch in which half of the single hashes look repeated still keeps them apart
    bound = sketch.build(one.select("t"), lambda d, o: distinct_shingles(d, o, words)[1], sketch.width_log2(total // 24))
    seen = one.sparkSession.sparkContext.broadcast(bound)
    met = checkpoint(_candidates(one, seen, words, similarity, slices).distinct())
    edges = verified(checkpoint(across(met.where("r is not null"), found)))
    found = components(found.select("v", F.col("component").alias("r")).unionByName(edges))
    crowd = met.where("r is null").select(F.col("v").alias("id"))
    if not crowd.isEmpty():
        known = found.withColumnRenamed("v", "id")
        marked = one.join(_bounded(crowd.join(known, "id", "left").select("id", F.coalesce("component", "id").alias("c"))), "id")
        edges = checkpoint(_crossed(marked, seen, words, similarity, slices))
        found = components(found.select("v", F.col("component").alias("r")).unionByName(edges))
    return found
