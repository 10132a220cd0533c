"""Supervised subword embeddings: hashed word, word-pair and character n-gram vectors, averaged, softmax on top.

Trained with stochastic gradient descent in numpy on a bounded sample of labelled rows (``sample``, lowest hashes of the
id first, so it is the same on every run). The output is linear in the average, so for scoring each bucket is reduced to
the one number it adds to the log-odds; the model that executors get is a fixed table of 2^18 floats at any input size.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Rolling, blocks, lean, mix, read, text_bytes, trim_driver
from .substring_dedup import word_spans

LOG2, WIDTH, GRAMS = 18, 12, (2, 3, 4)
THRESHOLD = 0.7
SAMPLE = 4_000
_HASH = Rolling(0x9E3779B97F4A7C15, 21)


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all features, row after row, and the number of each row.

    Features are character n-grams over the whole text, words, and pairs of neighbouring words; a word next to itself
    is one feature of its own, whatever the word.
    """
    prefix = _HASH.prefix(data)
    kinds, rows = [], []
    for n in GRAMS:
        at = np.arange(max(0, len(data) - n + 1))
        row = np.searchsorted(offsets, at, "right") - 1
        at, row = at[ok := at + n <= offsets[row + 1]], row[ok] if len(at) else row
        kinds.append(mix(_HASH.span(prefix, at, at + n) + np.uint64(n)))
        rows.append(row)
    starts, ends, begin = word_spans(data, offsets)
    word = _HASH.span(prefix, starts, ends)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(begin))
    kinds.append(mix(word + np.uint64(101)))
    rows.append(row)
    pair = np.flatnonzero(row[1:] == row[:-1]) if len(row) else np.zeros(0, np.int64)
    a, b = word[pair], word[pair + 1]
    kinds.append(np.where(a == b, mix(np.full(len(pair), 202, np.uint64)), mix(a * np.uint64(3) + b)))
    rows.append(row[pair])
    bucket = (np.concatenate(kinds) >> np.uint64(64 - LOG2)).astype(np.int32)
    row = np.concatenate(rows)
    return bucket[np.argsort(row, kind="stable")], np.bincount(row, minlength=len(offsets) - 1)


def train(texts: list[str], labels: np.ndarray, epochs: int = 8, rate: float = 0.5, seed: int = 7) -> tuple[np.ndarray, float]:
    """Log-odds that each bucket adds to a document's average, and the bias."""
    rng = np.random.default_rng(seed)
    vectors = ((rng.random((1 << LOG2, WIDTH), np.float32) - np.float32(0.5)) / WIDTH).astype(np.float32)
    out, bias = np.zeros((2, WIDTH), np.float32), np.zeros(2, np.float32)
    prior = np.clip(labels.mean() if len(labels) else 0.5, 0.01, 0.99)
    bias[:] = np.log([1 - prior, prior])
    rows = []
    for t in texts:
        data = np.frombuffer(t.encode(), np.uint8)
        ids, n = np.unique(features(data, np.array([0, len(data)]))[0], return_counts=True)
        rows.append((ids, (n / max(1, n.sum())).astype(np.float32)))
    total, step = max(1, epochs * len(rows)), 0
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            lr = rate * (1 - step / total)
            step += 1
            ids, share = rows[i]
            mean = share @ vectors[ids]
            z = out @ mean + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[labels[i]] -= 1
            back = p @ out
            out -= lr * np.outer(p, mean)
            bias -= 0.1 * lr * p
            vectors[ids] -= (lr * len(ids) ** 0.5) * share[:, None] * back
    return (vectors @ (out[1] - out[0])).astype(np.float32), float(bias[1] - bias[0])


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> tuple[np.ndarray, float]:
    """Train on at most ``sample`` labelled documents; a document with several labels takes the lowest, nulls none."""
    marked = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("_id")).agg(F.min(label_col).cast("int").alias("_label"))
    chosen = marked.orderBy(F.xxhash64("_id"), "_id").limit(sample)
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(chosen), "_id").select("_id", "_text", "_label").collect()
    rows.sort(key=lambda r: (r[0], r[1] or ""))
    model = train([r[1] or "" for r in rows], np.array([r[2] for r in rows], np.int64))
    del rows
    trim_driver(docs.sparkSession)
    return model


def score(docs: DataFrame, model: tuple[np.ndarray, float], text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with the probability of label 1; a column of the score's name is replaced.

    Null and empty texts get the model's prior; texts of any length are read whole; equal rows get equal scores; an empty
    table gives an empty result.
    """
    docs = docs.drop(*[c for c in docs.columns if c == score_col and c != text_col])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        weight, bias = shared.value
        for batch in batches:
            data, offsets = text_bytes(batch.column(batch.schema.get_field_index(text_col)))
            z = np.full(batch.num_rows, bias)
            for lo, hi in blocks(offsets, 1 << 18):
                bucket, n = features(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                row = np.repeat(np.arange(hi - lo), n)
                z[lo:hi] += np.bincount(row, weight[bucket], hi - lo) / np.maximum(n, 1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(1 / (1 + np.exp(-z)))], [*batch.schema.names, score_col])

    kinds = ", ".join(f"`{c}` {t}" for c, t in docs.dtypes)
    return docs.mapInArrow(lean(run), f"{kinds}, `{score_col}` double")


def held_out(id_col: str = "doc_id"):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    model = fit(docs, labels.where(~held_out()))
    out = score(docs.select("doc_id", "text"), model)
    return out.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
