"""Supervised subword embeddings for text quality.

A text is the average of learned hashed vectors of its words and byte n-grams
(a softmax layer stands on that average). Training is stochastic gradient
descent in numpy on at most `max_rows` labelled rows, chosen by a hash of the
id, and `max_bytes` of their features, which are counted on the executors. As the layers above
the average are linear, a trained model folds into one number per hash bucket:
scoring reads whole texts with one table of fixed size.

Defined results
    null and empty texts have no features: their score is the model's bias.
    Rows without a label, or with a null one, train nothing. Without any
    training rows of both classes, every score is the share of label 1 (0.5
    without rows). Repeated rows are scored, and trained on, each by itself.
    Only the text is an input of the score.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.llm.textbytes import eights, flat, give_back, pieces, slice_prints, words
from blockloom.scratch import stage

BUCKET_BITS = 18
NGRAMS = (3, 4)
MAX_ROWS = 6000
MAX_BYTES = 96 << 20
_SPREAD = np.uint64(0xD6E8FEB86659FD93)


def features(buf: np.ndarray, offsets: np.ndarray, bits: int = BUCKET_BITS, ngrams=NGRAMS):
    """Yields (bucket of each feature, first, last): row r has the features first[r]:last[r]."""
    shift = np.uint64(64 - bits)
    s, e, row = words(buf, offsets)
    at = np.searchsorted(row, np.arange(len(offsets)))
    yield (slice_prints(buf, s, e) >> shift).astype(np.int64), at[:-1], at[1:]
    here = eights(buf)
    for n in ngrams:
        m = max(0, len(buf) - n + 1)
        grams = ((here[:m] & np.uint64((1 << 8 * n) - 1)) + np.uint64(n << 56)) * _SPREAD
        yield (grams >> shift).astype(np.int64), np.minimum(offsets[:-1], m), np.minimum(np.maximum(offsets[:-1], offsets[1:] - n + 1), m)


class Model:
    """table: one weight per bucket, of the log-odds of label 1; bias."""

    def __init__(self, table: np.ndarray, bias: float, bits: int = BUCKET_BITS, ngrams=NGRAMS):
        self.table, self.bias, self.bits, self.ngrams = table, bias, bits, ngrams

    def score(self, column: pa.Array) -> np.ndarray:
        buf, offsets = flat(column)
        out = np.empty(len(offsets) - 1)
        for lo, hi in pieces(offsets):
            o = offsets[lo : hi + 1] - offsets[lo]
            total, count = np.zeros(hi - lo), np.zeros(hi - lo)
            for bucket, a, b in features(buf[offsets[lo] : offsets[hi]], o, self.bits, self.ngrams):
                upto = np.concatenate([[0.0], np.cumsum(self.table[bucket], dtype=np.float64)])
                total += upto[b] - upto[a]
                count += b - a
            out[lo:hi] = 1 / (1 + np.exp(-(self.bias + total / np.maximum(count, 1))))
        return out


def fit(examples, dim: int = 8, epochs: int = 6, rate: float = 0.6, seed: int = 11, bits: int = BUCKET_BITS, ngrams=NGRAMS, least_steps: int = 6000) -> Model:
    """examples: (label, buckets, shares) with distinct buckets and shares summing to 1. Few examples are seen more often."""
    labels = np.array([y for y, _, _ in examples], np.int64)
    if not len(labels) or labels.min() == labels.max():
        share = labels.mean() if len(labels) else 0.5
        return Model(np.zeros(1 << bits, np.float32), float(np.log(max(share, 1e-6) / max(1 - share, 1e-6))), bits, ngrams)
    rng = np.random.Generator(np.random.PCG64(seed))
    vectors = rng.uniform(-1 / dim, 1 / dim, (1 << bits, dim)).astype(np.float32)
    weights, bias = np.zeros((2, dim), np.float32), np.zeros(2, np.float32)
    epochs = max(epochs, -(-least_steps // len(examples)))
    steps, done = epochs * len(examples), 0
    for _ in range(epochs):
        for i in rng.permutation(len(examples)):
            y, bucket, share = examples[i]
            lr = rate * (1 - done / steps)
            done += 1
            rows = vectors[bucket]
            hidden = share @ rows
            z = weights @ hidden + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y] -= 1
            back = p @ weights
            weights -= lr * np.outer(p, hidden)
            bias -= lr * p
            # Each vector moves by its share; scaled so that a long text moves its words as far as a short one.
            vectors[bucket] = rows - (lr * np.outer(np.minimum(share * 50, 1), back)).astype(np.float32)
    return Model((vectors @ (weights[1] - weights[0])).astype(np.float32), float(bias[1] - bias[0]), bits, ngrams)


def counted(df: DataFrame) -> DataFrame:
    """(rank, y, text) -> (rank, y, buckets, shares): the features of training rows, counted where the texts are."""

    def count(batches):
        for batch in batches:
            buf, offsets = flat(batch.column("text"))
            ids, shares = [], []
            for r in range(batch.num_rows):
                b = buf[offsets[r] : offsets[r + 1]]
                all_ = np.concatenate([x for x, _, _ in features(b, np.array([0, len(b)]))])
                u, c = np.unique(all_, return_counts=True)
                ids.append(u.astype(np.int32).tobytes())
                shares.append((c / max(1, c.sum())).astype(np.float32).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("rank"), batch.column("y"), pa.array(ids, pa.binary()), pa.array(shares, pa.binary())], ["rank", "y", "buckets", "shares"])
        give_back()

    return df.mapInArrow(count, "rank long, y int, buckets binary, shares binary")


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality",
          max_rows: int = MAX_ROWS, max_bytes: int = MAX_BYTES, **options) -> Model:
    """Fit on at most max_rows rows of labels, those with the smallest hash of the id, and of these on as many as fit max_bytes of features."""
    chosen = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("__id"), F.col(label_col).cast("int").alias("y"))
    chosen = chosen.withColumn("rank", F.xxhash64("__id")).orderBy("rank", "__id", "y").limit(max_rows)
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "__id").select("rank", "y", "text")
    found = stage(counted(rows), "training_features")
    sizes = found.select("rank", F.octet_length("buckets").alias("b")).orderBy("rank").toPandas()  # repeated ids aside at most max_rows
    fits = sizes["rank"][2 * sizes["b"].cumsum() <= max_bytes]
    got = found.where(F.col("rank") <= (int(fits.iloc[-1]) if len(fits) else -(1 << 63))).select("y", "buckets", "shares").toLocalIterator()
    examples = [(int(r.y != 0), np.frombuffer(r.buckets, np.int32), np.frombuffer(r.shares, np.float32)) for r in got]
    examples.sort(key=lambda x: (x[0], x[1].tobytes()))
    model = fit(examples, **options)
    del examples, got
    give_back()
    return model


def score(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text") -> DataFrame:
    """The columns `keep` of docs, and score."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    slim = docs.select(*keep, F.col(text_col).alias("__text"))
    schema = docs.select(*keep).withColumn("score", F.lit(0.0)).schema

    def apply(batches):
        for batch in batches:
            text = batch.column("__text")
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(held.value.score(text))], [*keep, "score"])
        give_back()

    return slim.mapInArrow(apply, schema)
