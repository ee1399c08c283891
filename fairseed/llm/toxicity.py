"""Toxicity: logistic regression by FTRL-proximal over hashed word n-grams and skip-grams.

Every coordinate has its own learning rate, and an L1 term keeps weights at zero until the data insist, so
the model is a short list of (bucket, weight) that is cheap to send to workers. Training takes a bounded
sample of labelled rows whose hashed features come to the driver; scoring is one pass without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairseed.llm.boosting import sigmoid
from fairseed.llm.common import labelled_sample, mix64, word_hashes

#: Bounded sample of labelled rows for training.
SAMPLE = 10_000
BITS = 20
TOXIC_AT = 0.7
#: A to Z to lower case, ASCII punctuation to spaces.
_CLEAN = bytes(c + 32 if 65 <= c <= 90 else (32 if c < 128 and not (48 <= c <= 57 or 97 <= c <= 122 or c in (9, 10, 11, 12, 13, 32)) else c) for c in range(256))


def features(data: bytes, bits: int = BITS) -> np.ndarray:
    """Distinct buckets of the words, the word pairs and the pairs with one word between."""
    w = word_hashes(data.translate(_CLEAN), 0)
    if len(w) == 0:
        return np.empty(0, np.uint32)
    with np.errstate(over="ignore"):
        pairs = [mix64(w[:-k] * np.uint64(2 * k + 1) + mix64(w[k:] + np.uint64(k))) for k in (1, 2) if len(w) > k]
    return np.unique(np.concatenate([w, *pairs]) >> np.uint64(64 - bits)).astype(np.uint32)


@dataclass
class FtrlModel:
    bucket: np.ndarray
    weight: np.ndarray
    bias: float
    bits: int = BITS

    def dense(self) -> np.ndarray:
        w = np.zeros(1 << self.bits, np.float32)
        w[self.bucket] = self.weight
        return w


def fit(rows: list[np.ndarray], y: np.ndarray, epochs: int = 6, alpha: float = 8.0, beta: float = 1.0, l1: float = 8.0, l2: float = 0.0, least: int = 5, bits: int = BITS, seed: int = 3) -> FtrlModel:
    """One weight per bucket; the bias has no penalty. Rows are visited in a fixed random order. Buckets that
    fewer than ``least`` rows have are not learned from: they only carry noise into long texts."""
    count = np.zeros(1 << bits, np.int64)
    for r in rows:
        count[r] += 1
    rows = [r[count[r] >= least] for r in rows]
    z, n = np.zeros(1 << bits), np.zeros(1 << bits)
    p0 = (y.sum() + 1) / (len(y) + 2)
    bias, seen = float(np.log(p0 / (1 - p0))), 1.0

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        return np.where(np.abs(zi) > l1, (np.sign(zi) * l1 - zi) / ((beta + np.sqrt(n[i])) / alpha + l2), 0.0)

    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for r in rng.permutation(len(rows)):
            i = rows[r]
            w = weights(i)
            g = float(sigmoid(np.array(w.sum() + bias))) - y[r]
            old = n[i]
            new = old + g * g
            z[i] += g - (np.sqrt(new) - np.sqrt(old)) / alpha * w
            n[i] = new
            seen += g * g
            bias -= 0.1 * g / np.sqrt(seen)
    bucket = np.flatnonzero(np.abs(z) > l1)
    return FtrlModel(bucket, weights(bucket).astype(np.float32), bias, bits)


def train(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> FtrlModel:
    """Fit on at most ``limit`` labelled rows that are not held out."""
    sample = labelled_sample(docs, labels, "toxic", limit).select(F.col("_text").cast("binary"), "_y", "doc_id")

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array([features(x.as_py()).tobytes() for x in b.column(0)], pa.binary())], names=["y", "doc_id", "x"])

    rows = sorted(sample.mapInArrow(hashed, "y int, doc_id long, x binary").collect(), key=lambda r: (r["doc_id"], r["y"], bytes(r["x"])))
    return fit([np.frombuffer(bytes(r["x"]), np.uint32) for r in rows], np.array([r["y"] for r in rows], float))


def score(docs: DataFrame, model: FtrlModel) -> DataFrame:
    """Return doc_id, score for every row of ``docs(doc_id, text)``.

    A null or empty text gets the score of the bias alone. Rows are independent: repeated and null ids pass
    through, an empty table gives an empty result, other columns are ignored."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = model.dense()
        for b in batches:
            z = np.array([w[features(x.as_py() or b"", model.bits)].sum(dtype=np.float64) + model.bias for x in b.column(1)], float)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sigmoid(z), pa.float64())], names=["doc_id", "score"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(run, f"doc_id {kind}, score double")


def toxicity(docs: DataFrame, labels: DataFrame, at: float = TOXIC_AT) -> DataFrame:
    """Scores and verdicts (1 from ``at`` on) of all rows by a model of the labelled rows."""
    return score(docs, train(docs, labels)).withColumn("predicted", (F.col("score") >= at).cast("int"))
