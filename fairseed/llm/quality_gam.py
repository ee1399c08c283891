"""Quality classifier: an additive model with pairwise interactions, learned as lookup tables.

Features are cut into bins. Shallow trees are boosted one feature after the other, round after round, each
with a small step; the trees of a feature add up to one table with an entry per bin. Then the pairs that
explain most of what is left get tables of their own. A score is a sum of table entries, so scoring is
binning and additions on whole batches. Training takes a bounded sample; scoring needs no shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairseed.llm.boosting import bin_edges, digitise, sigmoid
from fairseed.llm.common import labelled_sample
from fairseed.llm.text_stats import NAMES, statistics

#: Bounded sample of labelled rows for training.
SAMPLE = 10_000
BINS, PAIR_BINS, PAIRS = 48, 12, 8


@dataclass
class AdditiveModel:
    base: float
    edges: list[np.ndarray]
    tables: list[np.ndarray]
    pairs: list[tuple[int, int]]
    pair_edges: list[np.ndarray]
    pair_tables: list[np.ndarray]

    def logit(self, x: np.ndarray) -> np.ndarray:
        b, z = digitise(x, self.edges), np.full(len(x), self.base)
        for j, t in enumerate(self.tables):
            z += t[b[:, j]]
        if self.pairs:
            c = digitise(x, self.pair_edges)
            for (i, j), t in zip(self.pairs, self.pair_tables, strict=True):
                z += t[c[:, i], c[:, j]]
        return z


def _two_cuts(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    """The step of a tree with up to three leaves over ordered bins: the best cut, then the best cut of a half."""

    def best(lo: int, hi: int) -> tuple[float, int]:
        if hi - lo < 2:
            return 0.0, -1
        a, b = g[lo:hi].cumsum(), h[lo:hi].cumsum()
        gain = a[:-1] ** 2 / (b[:-1] + ridge) + (a[-1] - a[:-1]) ** 2 / (b[-1] - b[:-1] + ridge) - a[-1] ** 2 / (b[-1] + ridge)
        k = int(gain.argmax())
        return float(gain[k]), lo + k + 1

    cuts = [0, len(g)]
    for _ in range(2):
        gain, at = max(best(a, b) for a, b in zip(cuts, cuts[1:], strict=False))
        if at < 0 or gain <= 1e-9:
            break
        cuts = sorted([*cuts, at])
    out = np.zeros(len(g))
    for a, b in zip(cuts, cuts[1:], strict=False):
        out[a:b] = g[a:b].sum() / (h[a:b].sum() + ridge)
    return out


def _cross(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, np.ndarray]:
    """(gain, step) of the best pair of cuts, one on each axis of a table."""
    a, b = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    q = [(a[:-1, :-1], b[:-1, :-1])]
    q += [(a[:-1, -1:] - q[0][0], b[:-1, -1:] - q[0][1]), (a[-1:, :-1] - q[0][0], b[-1:, :-1] - q[0][1])]
    q.append((a[-1, -1] - q[0][0] - q[1][0] - q[2][0], b[-1, -1] - q[0][1] - q[1][1] - q[2][1]))
    if q[0][0].size == 0:
        return 0.0, np.zeros_like(g)
    gain = sum(x * x / (y + ridge) for x, y in q)
    i, j = np.unravel_index(int(gain.argmax()), gain.shape)
    step = np.empty_like(g)
    for (x, y), rows, cols in zip(q, (slice(0, i + 1), slice(0, i + 1), slice(i + 1, None), slice(i + 1, None)), (slice(0, j + 1), slice(j + 1, None)) * 2, strict=True):
        step[rows, cols] = x[i, j] / (y[i, j] + ridge)
    return float(gain[i, j] - a[-1, -1] ** 2 / (b[-1, -1] + ridge)), step


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 120, rate: float = 0.1, pair_rounds: int = 40, ridge: float = 2.0) -> AdditiveModel:
    p0 = (y.sum() + 1) / (len(y) + 2)
    model = AdditiveModel(float(np.log(p0 / (1 - p0))), [bin_edges(x[:, j], BINS) for j in range(x.shape[1])], [], [], [], [])
    model.tables = [np.zeros(len(e) + 1) for e in model.edges]
    b, z = digitise(x, model.edges), np.full(len(y), model.base)
    for _ in range(rounds):
        for j, t in enumerate(model.tables):
            if len(t) < 2 or not len(y):
                continue
            p = sigmoid(z)
            step = rate * _two_cuts(np.bincount(b[:, j], y - p, len(t)), np.bincount(b[:, j], p * (1 - p), len(t)), ridge)
            t += step
            z += step[b[:, j]]
    model.pair_edges = [bin_edges(x[:, j], PAIR_BINS) for j in range(x.shape[1])]
    c, size = digitise(x, model.pair_edges), [len(e) + 1 for e in model.pair_edges]

    def sums(i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
        p, key = sigmoid(z), c[:, i].astype(np.int64) * size[j] + c[:, j]
        return tuple(np.bincount(key, v, size[i] * size[j]).reshape(size[i], size[j]) for v in (y - p, p * (1 - p)))

    gains = [(_cross(*sums(i, j), ridge)[0], i, j) for i in range(len(size)) for j in range(i) if size[i] > 1 and size[j] > 1] if len(y) else []
    model.pairs = [(i, j) for gain, i, j in sorted(gains, reverse=True)[:PAIRS] if gain > 1e-6]
    model.pair_tables = [np.zeros((size[i], size[j])) for i, j in model.pairs]
    for _ in range(pair_rounds):
        for (i, j), t in zip(model.pairs, model.pair_tables, strict=True):
            step = rate * _cross(*sums(i, j), ridge)[1]
            t += step
            z += step[c[:, i], c[:, j]]
    return model


def train(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> AdditiveModel:
    """Fit on at most ``limit`` labelled rows that are not held out."""
    sample = labelled_sample(docs, labels, "quality", limit).select(F.col("_text").cast("binary"), "_y", "doc_id")

    def stats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array([statistics(x.as_py())[1] for x in b.column(0)], pa.list_(pa.float64()))], names=["y", "doc_id", "x"])

    rows = sorted(sample.mapInArrow(stats, "y int, doc_id long, x array<double>").collect(), key=lambda r: (r["doc_id"], r["y"], r["x"]))
    return fit(np.array([r["x"] for r in rows], float).reshape(len(rows), len(NAMES)), np.array([r["y"] for r in rows], float))


def score(docs: DataFrame, model: AdditiveModel) -> DataFrame:
    """Return doc_id, score for every row of ``docs(doc_id, text)``.

    A null or empty text is scored like any other, with all features 0. Rows are independent: repeated and
    null ids pass through, an empty table gives an empty result, other columns are ignored."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.array([statistics(t.as_py() or b"")[1] for t in b.column(1)], float).reshape(b.num_rows, len(NAMES))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sigmoid(model.logit(x)), pa.float64())], names=["doc_id", "score"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(run, f"doc_id {kind}, score double")


def quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Scores and verdicts (1 from 0.5 on) of all rows by a model of the labelled rows."""
    return score(docs, train(docs, labels)).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
