"""Supervised subword embeddings: averaged vectors of hashed words and character n-grams, softmax on top.

The model is fitted on the driver by numpy stochastic gradient descent on at most MAX_TRAIN labelled
texts (the labelled ids of smallest hash; a documented bound, whatever the input). Scoring needs one
number per bucket, the bucket's vector times the difference of the two output vectors, so the whole
model is broadcast as a table of fixed size. Every text is scored whole, by array work on its bytes;
features of a word are summed once for each distinct word of a chunk.

A word that repeats its predecessor also counts as the token <repeat>.

Defined results: a null or empty text gets the score of no features; a null id is not held out; without
labelled rows of both classes the score is the share of label 1 (0.5 without any).
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_SPLIT, U64, hash_spans, mix64, ragged, table, text_chunks, word_spans

BUCKET_BITS = 18
DIM = 8
GRAMS = (3, 4)
MAX_TRAIN = 6000
EPOCHS = 10
BATCH = 32
RATE = 4.0
THRESHOLD = 0.3
REPEAT = 0  # bucket of the token <repeat>
_POINT = U64(0xC2B2AE3D27D4EB4F)


def _bucket(h: np.ndarray) -> np.ndarray:
    return 1 + (mix64(h) % U64((1 << BUCKET_BITS) - 1)).astype(np.int64)


def word_features(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray):
    """Buckets of given words: (buckets, owner), first the words, then their character n-grams."""
    lengths = ends - starts
    raw = data[ragged(starts, lengths)]
    # code points: bytes that do not continue a character
    first = (raw & 0xC0) != 0x80
    points = np.frombuffer(raw.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32).astype(np.uint64)
    byte_at = np.concatenate([[0], np.cumsum(lengths)])
    count = np.concatenate([[0], np.cumsum(first)])[byte_at]
    if count[-1] != len(points):  # broken text: fall back to bytes
        points, count = raw.astype(np.uint64), byte_at
    n = np.diff(count)
    owner = np.repeat(np.arange(len(n)), n)
    begin, end = count[:-1][owner], count[1:][owner]
    here = np.arange(len(points))
    out, own = [_bucket(hashes)], [np.arange(len(n))]
    for g in GRAMS:
        ok = np.flatnonzero(here + g <= end)
        h = np.full(len(ok), g, np.uint64)
        for j in range(g):
            h = (h ^ points[ok + j]) * _POINT
            h ^= h >> U64(29)
        h += (here[ok] == begin[ok]).astype(np.uint64) + (here[ok] + g == end[ok]).astype(np.uint64) * U64(2)
        out.append(_bucket(h))
        own.append(owner[ok])
    return np.concatenate(out), np.concatenate(own)


def _words(data, offsets):
    starts, ends, at = word_spans(data, offsets, SPACE_SPLIT)
    h = hash_spans(data, starts, ends)
    distinct, first, back = np.unique(h, return_index=True, return_inverse=True)
    again = np.zeros(len(h), bool)
    again[1:] = h[1:] == h[:-1]
    again[at[:-1][at[:-1] < len(h)]] = False
    return starts[first], ends[first], distinct, back, again, at


def _row_sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.diff(np.concatenate([[0.0], np.cumsum(values)])[at])


class SubwordClassifier:
    """score(text) = softmax over two classes of the averaged feature vectors."""

    def __init__(self, weights: np.ndarray, bias: float):
        self.weights, self.bias = weights, bias

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        s, e, h, back, again, at = _words(data, offsets)
        bucket, owner = word_features(data, s, e, h)
        total = np.bincount(owner, self.weights[bucket], len(h))
        many = np.bincount(owner, minlength=len(h)).astype(np.float64)
        sums = _row_sums(total[back] + again * self.weights[REPEAT], at)
        n = _row_sums(many[back] + again, at)
        return 1.0 / (1.0 + np.exp(-np.clip(sums / np.maximum(n, 1) + self.bias, -40, 40)))

    @classmethod
    def fit(cls, texts: list[str | None], labels: list[int], seed: int = 7) -> SubwordClassifier:
        y = np.array(labels, np.int64)
        if len(set(labels)) < 2:
            share = float(np.clip(y.mean() if len(y) else 0.5, 1e-6, 1 - 1e-6))
            return cls(np.zeros(1 << BUCKET_BITS), float(np.log(share / (1 - share))))
        rows = []
        for _, data, offsets in text_chunks(pa.array(texts, pa.string())):
            s, e, h, back, again, at = _words(data, offsets)
            bucket, owner = word_features(data, s, e, h)
            order = np.argsort(owner, kind="stable")
            bucket, where = bucket[order], np.searchsorted(owner[order], np.arange(len(h) + 1))
            for k in range(len(offsets) - 1):
                mine = back[at[k] : at[k + 1]]
                w, c = np.unique(mine, return_counts=True)
                n = where[w + 1] - where[w]
                b = np.concatenate([bucket[ragged(where[w], n)], [REPEAT]])
                v = np.concatenate([np.repeat(c, n), [again[at[k] : at[k + 1]].sum()]]).astype(np.float64)
                u, i = np.unique(b, return_inverse=True)
                v = np.bincount(i, v)
                rows.append((u[v > 0], (v / max(v.sum(), 1))[v > 0]))
        rng = np.random.default_rng(seed)
        vectors = rng.uniform(-1 / DIM, 1 / DIM, (1 << BUCKET_BITS, DIM))
        output = np.zeros((2, DIM))
        prior = np.bincount(y, minlength=2) / len(y)
        offset = np.log(prior)
        steps, done = EPOCHS * -(-len(rows) // BATCH), 0
        for _ in range(EPOCHS):
            order = rng.permutation(len(rows))
            for lo in range(0, len(order), BATCH):
                batch = order[lo : lo + BATCH]
                idx = np.concatenate([rows[i][0] for i in batch])
                val = np.concatenate([rows[i][1] for i in batch])
                doc = np.repeat(np.arange(len(batch)), [len(rows[i][0]) for i in batch])
                used, inv = np.unique(idx, return_inverse=True)
                e = vectors[used]
                hidden = np.stack([np.bincount(doc, val * e[inv, d], len(batch)) for d in range(DIM)], 1)
                z = hidden @ output.T + offset
                z = np.exp(z - z.max(axis=1, keepdims=True))
                grad = z / z.sum(axis=1, keepdims=True)
                grad[np.arange(len(batch)), y[batch]] -= 1
                rate = RATE * (1 - done / steps)
                back_h = grad @ output
                output -= rate * (grad.T @ hidden) / len(batch)
                offset -= 0.1 * rate * grad.mean(axis=0)
                step = np.stack([np.bincount(inv, val * back_h[doc, d], len(used)) for d in range(DIM)], 1)
                vectors[used] -= rate * step
                done += 1
        return cls(vectors @ (output[1] - output[0]), float(offset[1] - offset[0]))


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", folds: int = 5, max_rows: int = MAX_TRAIN) -> SubwordClassifier:
    """Fit on labelled rows whose id is not held out; at most max_rows of them."""
    ids = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where(F.col("y").isin(0, 1) & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds != 0))
    picked = ids.orderBy(F.xxhash64("doc_id"), "y").limit(max_rows)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id").orderBy("doc_id", "y").limit(max_rows)
    got = [(r["text"], r["y"]) for r in rows.toLocalIterator()]
    return SubwordClassifier.fit([t for t, _ in got], [y for _, y in got])


SCORE_SCHEMA = "doc_id long, held_out boolean, score double, predicted int"


def score_quality(docs: DataFrame, model: SubwordClassifier, folds: int = 5, threshold: float = THRESHOLD) -> DataFrame:
    told = docs.sparkSession.sparkContext.broadcast((model.weights.astype(np.float32), model.bias))

    def work(batches):
        own = SubwordClassifier(told.value[0].astype(np.float64), told.value[1])
        for b in batches:
            ids = b.column(0)
            out = np.array([i is not None and zlib.crc32(str(i).encode()) % folds == 0 for i in ids.to_pylist()], bool)
            for first, data, offsets in text_chunks(b.column(1)):
                score = own.score(data, offsets)
                n = len(score)
                yield pa.RecordBatch.from_arrays([ids.slice(first, n), pa.array(out[first : first + n]), pa.array(score), pa.array((score >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(work, SCORE_SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_quality(docs, train(docs, table(spark, sf_dir, "labels")))
