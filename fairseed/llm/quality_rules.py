"""Quality rules: fixed rules first, then isolation forests over groups of rule statistics.

Random splits isolate unusual documents after few steps; the mean path length over the trees becomes
an anomaly score. Each group of statistics has a forest of its own, grown without labels, so that one odd
statistic is not drowned by many ordinary ones. The scores beyond which a document is rejected are calibrated
on all labelled rows that are not held out. The trees, each of which is grown on a few rows by design, draw these from
a bounded sample; scoring is one pass without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairseed.llm.common import held_out, labelled_sample
from fairseed.llm.text_stats import NAMES, RULES, statistics

#: Bounded sample of labelled rows from which the trees draw theirs.
SAMPLE = 8_000
TREES, PER_TREE = 150, 64
#: Statistics that are judged together.
GROUPS = (("word_length", "short_words"), ("symbols", "pipes"), ("dup_lines", "repeat_words", "distinct_words"))
#: Largest share of good labelled rows that a threshold may reject.
GOOD_LOST = 0.005
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50


def mean_path(n: np.ndarray | float) -> np.ndarray:
    """Mean depth of an unsuccessful search among n random keys."""
    n = np.asarray(n, float)
    with np.errstate(divide="ignore", invalid="ignore"):
        c = 2 * (np.log(n - 1) + np.euler_gamma) - 2 * (n - 1) / n
    return np.where(n > 2, c, np.where(n == 2, 1.0, 0.0))


@dataclass
class IsolationForest:
    """Trees in heap order. Leaves have feature -1 and carry the path length that ends there."""

    feature: np.ndarray
    cut: np.ndarray
    path: np.ndarray
    depth: int
    norm: float

    def score(self, x: np.ndarray) -> np.ndarray:
        """0 to 1, higher: more unusual."""
        total = np.zeros(len(x))
        rows = np.arange(len(x))
        for f, c, p in zip(self.feature, self.cut, self.path, strict=True):
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                k = f[at]
                at = np.where(k < 0, at, 2 * at + 1 + (x[rows, k] >= c[at]))
            total += p[at]
        return 2.0 ** (-total / len(self.feature) / self.norm)


def fit_isolation(x: np.ndarray, trees: int = TREES, per_tree: int = PER_TREE, seed: int = 7) -> IsolationForest:
    """Random splits over the range of the rows of a node, until a row is alone or the depth of a balanced tree is reached."""
    rng = np.random.default_rng(seed)
    m = min(per_tree, len(x))
    depth = max(1, int(np.ceil(np.log2(max(2, m)))))
    size = 2 ** (depth + 1) - 1
    feature, cut, path = np.full((trees, size), -1, np.int32), np.zeros((trees, size)), np.zeros((trees, size))
    for t in range(trees):
        todo = [(0, 0, rng.choice(len(x), m, replace=False))] if m else []
        while todo:
            node, d, rows = todo.pop()
            lo, hi = x[rows].min(0), x[rows].max(0)
            can = np.flatnonzero(hi > lo)
            if d == depth or len(rows) < 2 or len(can) == 0:
                path[t, node] = d + mean_path(len(rows))
                continue
            j = rng.choice(can)
            c = rng.uniform(lo[j], hi[j])
            c = c if c > lo[j] else hi[j]
            feature[t, node], cut[t, node] = j, c
            right = x[rows, j] >= c
            todo += [(2 * node + 1, d + 1, rows[~right]), (2 * node + 2, d + 1, rows[right])]
    return IsolationForest(feature, cut, path, depth, float(max(mean_path(m), 1.0)))


def calibrate(score: np.ndarray, y: np.ndarray, lost: float = GOOD_LOST) -> float:
    """Among thresholds that reject at most a share ``lost`` of the good rows, the middle of those that tell both classes apart best."""
    ok, off = np.sort(score[y == 1]), np.sort(score[y == 0])
    floor = ok[max(0, int(np.ceil(len(ok) * (1 - lost))) - 1)]
    tries = np.unique(np.concatenate([[floor], ok[ok >= floor], off[off >= floor]])) + 1e-9
    gain = -(1 - np.searchsorted(ok, tries, "right") / len(ok))
    if len(off):
        gain += 1 - np.searchsorted(off, tries, "right") / len(off)
    best = np.flatnonzero(gain >= gain.max() - 1e-12)
    return float(tries[best[len(best) // 2]])


@dataclass
class RuleModel:
    """Forests with the columns that they look at and their thresholds; none of them without enough labelled rows."""

    forests: list[tuple[list[int], IsolationForest, float]]
    centre: np.ndarray
    scale: np.ndarray

    def scaled(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.centre) / self.scale, -20, 20)

    def anomaly(self, x: np.ndarray) -> np.ndarray:
        """The largest score in units of its threshold: a document is rejected above 1."""
        z, out = self.scaled(x), np.zeros(len(x))
        for columns, forest, threshold in self.forests:
            out = np.maximum(out, forest.score(z[:, columns]) / threshold)
        return out


def train(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> RuleModel:
    """Grow forests on at most ``limit`` labelled rows, good and bad alike; the labels only set the thresholds, and
    those are set on all labelled rows. Of the rows beyond the sample the driver takes three scores and a label each."""
    sample = labelled_sample(docs, labels, "quality", limit).select(F.col("_text").cast("binary"), "_y", "doc_id")

    def stats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [statistics(x.as_py()) for x in b.column(0)]
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array([c[0] for c, _ in found], pa.int64()), pa.array([c[4] for c, _ in found], pa.int64()), pa.array([f for _, f in found], pa.list_(pa.float64()))], names=["y", "doc_id", "n", "r", "x"])

    rows = sorted(sample.mapInArrow(stats, "y int, doc_id long, n long, r long, x array<double>").collect(), key=lambda r: (r["doc_id"], r["y"], r["n"]))
    rows = [r for r in rows if not base_failed(r["n"], r["r"])]
    model = fit_rules(np.array([r["x"] for r in rows], float).reshape(len(rows), len(NAMES)), np.array([r["y"] for r in rows], int))
    if not model.forests:
        return model
    return recalibrate(model, docs, labels)


def recalibrate(model: RuleModel, docs: DataFrame, labels: DataFrame) -> RuleModel:
    """The model with the thresholds that all labelled rows give, as ``labelled_sample`` takes them but without its limit.
    Texts are scored where they lie; only ids and scores move, and labelled scores come to the driver packed."""
    kind = dict(docs.dtypes)["doc_id"]

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [statistics(x.as_py()) for x in b.column(2)]
            if found:
                z = model.scaled(np.array([f for _, f in found]))
                score = np.stack([forest.score(z[:, columns]) for columns, forest, _ in model.forests], 1)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([base_failed(c[0], c[4]) for c, _ in found]), pa.array(list(score), pa.list_(pa.float64()))], names=["doc_id", "h", "failed", "score"])

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                rows = np.concatenate([b.column(0).to_numpy(zero_copy_only=False)[:, None], np.array(b.column(1).to_pylist())], 1)
                yield pa.RecordBatch.from_arrays([pa.array([rows.tobytes()], pa.binary())], names=["packed"])

    text = F.coalesce(F.col("text"), F.lit(""))
    own = docs.where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.xxhash64(text).alias("h"), text.cast("binary").alias("text"))
    scored = own.mapInArrow(judge, f"doc_id {kind}, h long, failed boolean, score array<double>").groupBy("doc_id").agg(F.min(F.struct("h", "failed", "score")).alias("s"))
    known = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy("doc_id").agg(F.max("quality").cast("double").alias("y"))
    rows = scored.join(known, "doc_id").where("not s.failed").select("y", "s.score").mapInArrow(packed, "packed binary")
    got = np.concatenate([np.frombuffer(r["packed"]).reshape(-1, 1 + len(model.forests)) for r in rows.collect()])
    return RuleModel([(columns, forest, calibrate(got[:, k + 1], got[:, 0])) for k, (columns, forest, _) in enumerate(model.forests)], model.centre, model.scale)


def fit_rules(x: np.ndarray, y: np.ndarray) -> RuleModel:
    if (y == 1).sum() < 16:
        return RuleModel([], np.zeros(len(NAMES)), np.ones(len(NAMES)))
    centre = np.median(x, 0)
    model = RuleModel([], centre, np.maximum(np.quantile(np.abs(x - centre), 0.9, axis=0), 1e-3))
    z = model.scaled(x)
    for group in GROUPS:
        columns = [NAMES.index(n) for n in group]
        forest = fit_isolation(z[:, columns])
        model.forests.append((columns, forest, calibrate(forest.score(z[:, columns]), y)))
    return model


def base_failed(n_words: int, n_repeat: int) -> bool:
    return n_words < MIN_WORDS or 100 * n_repeat > MAX_REPEAT_PERCENT * n_words


def apply_rules(docs: DataFrame, model: RuleModel) -> DataFrame:
    """Return doc_id, the five counts, base_failed, kept, anomaly for every row of ``docs(doc_id, text)``.

    A null or empty text has no words and fails the base rules. Rows are independent: repeated ids and
    null ids pass through, an empty table gives an empty result, other columns are ignored."""
    kind = dict(docs.dtypes)["doc_id"]
    counts = ", ".join(f"{n} long" for n in RULES)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [statistics(x.as_py() or b"") for x in b.column(1)]
            if not found:
                continue
            score = model.anomaly(np.array([f for _, f in found]))
            failed = [base_failed(c[0], c[4]) for c, _ in found]
            kept = [not f and bool(s <= 1) for f, s in zip(failed, score, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([c[i] for c, _ in found], pa.int64()) for i in range(len(RULES))), pa.array(failed), pa.array(kept), pa.array(score)], names=["doc_id", *RULES, "base_failed", "kept", "anomaly"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(judge, f"doc_id {kind}, {counts}, base_failed boolean, kept boolean, anomaly double")


def quality_rules(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return apply_rules(docs, train(docs, labels))
