"""URL verdicts: longest host and path rule, else the ratio of two smoothed variable-order character models.

URLs that a rule allows or blocks teach the accepted and the rejected model. Characters are predicted from up to ORDER
characters before them; each order is smoothed into the next lower one by the number of distinct successors of its
context (Witten and Bell). Counts are kept in hashed tables that grow with the number of labelled characters, a quarter of
a cell for each and order, from 2^MIN_LOG2 up to 2^MAX_LOG2 cells, so what is broadcast has a bound. One in FOLDS of the
labelled URLs is kept from the models; the difference of log-likelihoods per character is compared with the threshold
that parts those best.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.core.broadcast import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Rolling, blocks, lean, mix, pack, packed_batches, read, text_bytes, unpack

ORDER, MIN_LOG2, MAX_LOG2, BINS, ALPHABET, FOLDS = 5, 16, 22, 2001, 256, 5
#: Fixed values of the task: (verdict, host, path).
RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]
_HASH = Rolling(0x9E3779B97F4A7C15, 31)


def host_of(url):
    rest = F.regexp_extract(url, r"(?s)://([^/?#]*)", 1)
    return F.coalesce(F.translate(rest, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url):
    return F.coalesce(F.regexp_extract(url, r"(?s)://[^/?#]*([^?#]*)", 1), F.lit(""))


def with_rules(pages: DataFrame, rules=RULES, url_col: str = "url") -> DataFrame:
    """``host``, ``path`` and the longest fitting ``rule`` (host and path as one string) with its ``_by_rule`` verdict."""
    out = pages.withColumn("host", host_of(F.col(url_col))).withColumn("path", path_of(F.col(url_col)))
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, host, path in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1], r[2])):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        rule, verdict = F.when(fits, host + path).otherwise(rule), F.when(fits, kind).otherwise(verdict)
    return out.withColumn("rule", rule).withColumn("_by_rule", verdict)


def _grams(data: np.ndarray, offsets: np.ndarray):
    """Per order k: hash of the k characters before each position (fewer at a start: those there are) and of k + 1."""
    prefix, at = _HASH.prefix(data), np.arange(len(data))
    begin = np.repeat(offsets[:-1], np.diff(offsets))
    for k in range(ORDER + 1):
        lo = np.maximum(at - k, begin)
        yield k, mix(_HASH.span(prefix, lo, at) + np.uint64(k + 1)), mix(_HASH.span(prefix, lo, at + 1) + np.uint64(k + 1001))


def _cell(h: np.ndarray, size: int) -> np.ndarray:
    return (h >> np.uint64(65 - size.bit_length())).astype(np.int64)


def train(labelled: DataFrame) -> np.ndarray:
    """Hashed counts of the labelled URLs (url, label): successors, contexts and distinct successors, by model and order."""
    characters = labelled.agg(F.sum(F.octet_length("url"))).first()[0] or 0
    size = 1 << int(min(MAX_LOG2, max(MIN_LOG2, np.ceil(np.log2(max(1, characters / 4))))))

    def count(batches):
        def flush(held):
            for (side, k), parts in held.items():
                pair, context, n = (np.concatenate(x) for x in zip(*parts, strict=True))
                pair, first, where = np.unique(pair, return_index=True, return_inverse=True)
                yield side, k, pack(pair.astype(np.int32), context[first].astype(np.int32), np.bincount(where, n).astype(np.int64))

        def rows():
            held, volume = {}, 0
            for batch in batches:
                label = np.array(batch.column(1).to_pylist()) == "allow"
                data, offsets = text_bytes(batch.column(0))
                for lo, hi in blocks(offsets, 1 << 18):
                    part, off = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                    kind = np.repeat(label[lo:hi], np.diff(off))
                    for k, context, successor in _grams(part, off):
                        for side in (False, True):
                            mine = kind == side
                            pair, first, n = np.unique(_cell(successor[mine], size), return_index=True, return_counts=True)
                            if len(pair):
                                held.setdefault((int(side), k), []).append((pair, _cell(context[mine][first], size), n))
                                volume += len(pair)
                    if volume > 2_000_000:  # once a task, unless it is large
                        yield from flush(held)
                        held, volume = {}, 0
            yield from flush(held)

        yield from packed_batches(rows(), ["side", "k", "blob"], [pa.int32(), pa.int32(), pa.binary()])

    def merge(batches):
        tables: dict[tuple[int, int], list[np.ndarray]] = {}
        for batch in batches:
            for side, k, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                pair, context, n = unpack(blob)
                count_, of = tables.setdefault((side, k), [np.zeros(size, np.int64), np.full(size, -1, np.int32)])
                count_[pair] += n
                of[pair] = np.maximum(of[pair], context)
        for (side, k), (count_, of) in tables.items():
            some = np.flatnonzero(count_)
            contexts = np.bincount(of[some], count_[some], size).astype(np.float32)
            distinct = np.bincount(of[some], minlength=size).astype(np.float32)
            yield pa.RecordBatch.from_arrays([pa.array([side], pa.int32()), pa.array([k], pa.int32()), pa.array([pack(count_.astype(np.float32), contexts, distinct)], pa.binary())], ["side", "k", "blob"])

    kinds = "side int, k int, blob binary"
    rows = labelled.mapInArrow(lean(count), kinds).repartition(2 * (ORDER + 1), "side", "k").mapInArrow(lean(merge), kinds).toLocalIterator()
    model = np.zeros((3, 2, ORDER + 1, size), np.float32)
    for side, k, blob in rows:
        for i, table in enumerate(unpack(blob)):
            model[i, side, k] = table
    return model


def ratio(data: np.ndarray, offsets: np.ndarray, model: np.ndarray) -> np.ndarray:
    """Log-likelihood under the accepted model less that under the rejected, per character; 0 for empty texts."""
    p, size = [np.full(len(data), 1 / ALPHABET) for _ in range(2)], model.shape[-1]
    for k, context, successor in _grams(data, offsets):
        c, s = _cell(context, size), _cell(successor, size)
        for side in range(2):
            n, total, kinds = (model[i, side, k] for i in range(3))
            down = total[c] + kinds[c]
            seen = down > 0
            p[side][seen] = (np.minimum(n[s], total[c])[seen] + kinds[c][seen] * p[side][seen]) / down[seen]
    each = np.log(p[1]) - np.log(p[0])
    sums = np.concatenate([[0.0], np.cumsum(each)])
    n = np.diff(offsets)
    return (sums[offsets[1:]] - sums[offsets[:-1]]) / np.maximum(n, 1)


def scored(pages: DataFrame, shared: Broadcast, url_col: str = "url") -> DataFrame:
    """``pages`` with ``ratio`` under the model that is broadcast."""

    def run(batches):
        for batch in batches:
            data, offsets = text_bytes(batch.column(batch.schema.get_field_index(url_col)))
            out = np.zeros(batch.num_rows)
            for lo, hi in blocks(offsets, 1 << 18):
                out[lo:hi] = ratio(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], shared.value)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out)], [*batch.schema.names, "ratio"])

    return pages.mapInArrow(lean(run), ", ".join(f"`{c}` {t}" for c, t in pages.dtypes) + ", ratio double")


def calibrate(labelled: DataFrame, shared: Broadcast) -> float:
    """Threshold of best balanced accuracy on these labelled URLs, from a histogram of BINS cells over -10..10."""
    cell = F.greatest(F.lit(0), F.least(F.lit(BINS - 1), F.floor((F.col("ratio") + 10) / 20 * BINS)))
    rows = scored(labelled, shared).groupBy(cell.alias("cell"), "label").agg(F.count(F.lit(1)).alias("n")).collect()
    good, bad = np.zeros(BINS), np.zeros(BINS)
    for c, label, n in rows:
        (good if label == "allow" else bad)[int(c)] += n
    if not good.sum() or not bad.sum():
        return 0.0
    below_good, below_bad = (np.concatenate([[0], np.cumsum(x)]) / x.sum() for x in (good, bad))
    gain = below_bad - below_good
    best = np.flatnonzero(gain >= gain.max() - 1e-12)
    return float(best[len(best) // 2] / BINS * 20 - 10)


def filter_urls(pages: DataFrame, rules=RULES, url_col: str = "url") -> DataFrame:
    """``pages`` with host, path, rule (null where none fits), ratio and verdict.

    Null urls and those without ``://`` have an empty host and path and are judged by the method; a null or empty url
    has ratio 0. Columns of the result's names are replaced; urls of any length are read whole; equal urls get equal
    verdicts. Without URLs of both kinds to learn from, or on an empty table, the threshold is 0 and all that no rule
    fits are allowed unless the one model there is says otherwise.
    """
    drop = [c for c in ("host", "path", "rule", "ratio", "verdict", "_by_rule") if c in pages.columns and c != url_col]
    ruled = with_rules(pages.drop(*drop), rules, url_col)
    labelled = ruled.where(F.col("_by_rule").isNotNull() & F.col(url_col).isNotNull()).select(F.col(url_col).alias("url"), F.col("_by_rule").alias("label"))
    kept_back = F.pmod(F.xxhash64("url"), F.lit(FOLDS)) == 0
    # one broadcast for both passes: every executor keeps a copy of each on its disk
    shared = pages.sparkSession.sparkContext.broadcast(train(labelled.where(~kept_back)))
    threshold = calibrate(labelled.where(kept_back), shared)
    out = scored(ruled, shared, url_col)
    return out.withColumn("verdict", F.coalesce("_by_rule", F.when(F.col("ratio") >= threshold, "allow").otherwise("block"))).drop("_by_rule")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(read(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "ratio")
