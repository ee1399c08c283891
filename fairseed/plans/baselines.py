"""The four heuristics that the saturation search is compared with, and simple references. All use the same budget."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from fairseed.functions import bounds
from fairseed.functions.coin import base
from fairseed.operators.lenses import Lenses
from fairseed.operators.rr import TooLarge
from fairseed.operators.select import Objective
from fairseed.plans.search import FAR, Problem, Result, Settings, _highs, _looks, _lows, _widths, measure, single_lens_select


def _budget(p: Problem, s: Settings) -> int:
    return min(s.size(len(p.lenses)), p.n)


def ratio_greedy(p: Problem, s: Settings) -> Result:
    """Greedy straight on the smallest ratio. It has no constant factor: the smallest ratio isn't submodular. Without a limit it
    goes on until its goal is met, or until its picks surely miss it however many samples there are."""
    began, groups, stored = time.perf_counter(), p.groups, p.stored
    r1, r2 = p.collection(p.stream(10, 0)), p.collection(p.stream(10, 1))
    width, refs = _widths(p.arrays), np.array(p.ref_list())
    cap = s.max_groups or FAR
    theta = min(s.start, cap)
    looks = _looks(theta, cap)
    while True:
        g = r1.upto(theta).greedy(_budget(p, s), Objective("ratio", p.ref_list()), k=s.k)
        value = r2.upto(theta).value(g.picks)
        lo = (_lows(value, theta, s.delta / (2 * looks), width, s.scale) / refs).min()
        hi = (_highs(g.upper, theta, s.delta / (2 * looks), width, s.scale) / refs).min()
        ok = lo >= (bounds.ONE_MINUS_1_E - s.eps) * hi
        most = (_highs(value, theta, s.delta / (2 * looks), width, s.scale) / refs).min()
        least = (_lows(g.upper, theta, s.delta / (2 * looks), width, s.scale) / refs).min()
        if ok or most < (bounds.ONE_MINUS_1_E - s.eps) * least or theta >= cap:
            return Result(g.picks, bool(ok), p.groups - groups, p.stored - stored, time.perf_counter() - began)
        theta = min(2 * theta, cap)


def best_lens(p: Problem, s: Settings, nodes: DataFrame, lenses: Lenses, runs: int = 300) -> Result:
    """A solution for each lens; the one with the best robust score by simulation stays."""
    began, groups, stored = time.perf_counter(), p.groups, p.stored
    best, at = -1.0, []
    trace = []
    for q in p.lenses:
        seeds, _, _ = single_lens_select(p, q, _budget(p, s), s.k, s.eps, s.delta, s.max_groups, purpose=11, start=s.start)
        rho, _ = measure(p, nodes, lenses, seeds, runs, 910 + q)
        trace.append({"lens_id": q, "rho": rho})
        if rho > best:
            best, at = rho, seeds
    return Result(at, False, p.groups - groups, p.stored - stored, time.perf_counter() - began, trace)


def mean_greedy(p: Problem, s: Settings, weights: str = "flat", of: str = "reach") -> Result:
    """Greedy on the mean over lenses and communities, each community with weight 1 or with its own weight; ``of``
    says whether hits or already weighted hits are averaged."""
    began, groups, stored = time.perf_counter(), p.groups, p.stored
    a = p.arrays
    alpha = a.ppm / 1e6
    w = a.size * (np.ones(len(alpha)) if weights == "flat" else alpha) * (alpha if of == "fair" else 1.0)
    purpose = 12 + 2 * (weights == "alpha") + (of == "fair")
    r1, r2 = p.collection(p.stream(purpose, 0), weights=w), p.collection(p.stream(purpose, 1), weights=w)
    cap = s.max_groups or FAR
    size, theta = _budget(p, s), min(s.start, cap)
    looks = _looks(theta, cap)
    total = float(w.sum())
    goal = 1 - math.exp(-size / s.k) - s.eps
    while True:
        g = r1.upto(theta).greedy(size, Objective("mean"), k=s.k)
        lo = bounds.lower(float(r2.upto(theta).value(g.picks).sum()) * theta, theta, s.delta / (2 * looks), total)
        hi = bounds.upper(float(g.upper.sum()) * theta, theta, s.delta / (2 * looks), total)
        if lo >= goal * hi or theta >= cap:
            return Result(g.picks, bool(lo >= goal * hi), p.groups - groups, p.stored - stored, time.perf_counter() - began)
        theta = min(2 * theta, cap)


def simulated(p: Problem, picks: list[int], candidates: list[int], runs: int, stream: int = 950) -> DataFrame:
    """(node_id, values): lens values of ``picks`` and one more node, by forward simulation; a row for each candidate."""
    shared, state, model = p.shared, base(p.seed * 1000 + stream, 11), p.model

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = shared.value
        for b in batches:
            got = []
            for v in b.column(0).to_pylist():
                _, node = a.csr.forward(np.arange(runs), np.array([*picks, v], np.int64), state, model)
                got.append(a.values(node, runs).tolist())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.float64()))], names=["node_id", "values"])

    rows = p.spark.createDataFrame([(int(v),) for v in candidates], "node_id long").repartition(max(1, min(p.spark.sparkContext.defaultParallelism, len(candidates) // 8)))
    return rows.mapInArrow(run, "node_id long, values array<double>")


def monte_carlo_greedy(p: Problem, k: int, c: float, runs: int = 100, candidates: list[int] | None = None) -> Result:
    """Plain hill climbing on the surrogate with forward simulation for each gain, over all nodes unless ``candidates``
    are given: n * k * runs cascades, so for small inputs only. All gains of a step are one job."""
    if p.joins:
        raise TooLarge("hill climbing by simulation needs a graph that fits arrays")
    began = time.perf_counter()
    pool = [int(v) for v in (p.arrays.csr.ids if candidates is None else candidates)]
    refs, picks = np.array(p.ref_list()), []
    for _ in range(min(k, len(pool))):
        rows = simulated(p, picks, [v for v in pool if v not in picks], runs).collect()
        score = {r["node_id"]: round(float(np.minimum(np.array(r["values"]) / refs, c).sum()), 9) for r in rows}
        picks.append(max(score, key=lambda v: (score[v], -v)))
    return Result(picks, False, 0, 0, time.perf_counter() - began)
