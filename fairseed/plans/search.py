"""The solvers: single-lens selection, two-phase selection for a threshold, and the saturation search over thresholds.

The driver keeps seeds and lens values, and sets up to a checked number of entries; beyond it sets stay tables and greedy
selection runs on them. Samples are drawn by Spark jobs, append-only by index range, with a stream of their own for
each purpose, round and collection; selection never sees the confirming collection.
"""

from __future__ import annotations

import itertools
import math
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.functions import bounds
from fairseed.operators.diffusion import ARRAY_EDGES, cascade, reach, spread_exact
from fairseed.operators.graphs import Graph
from fairseed.operators.lenses import Lenses
from fairseed.operators.rr import Arrays, TooLarge, long_form, sample_array, sample_join
from fairseed.operators.select import GATHER, ArraySets, Objective, StoredSets, no_spread_set
from fairseed.sources.tables import cut


@dataclass
class Result:
    seeds: list[int]
    #: the promise of the search holds: every refused threshold is surely out of reach, and one was accepted
    certified: bool = False
    groups: int = 0
    stored: int = 0
    seconds: float = 0.0
    trace: list[dict] = field(default_factory=list)
    uncertified: list[int] = field(default_factory=list)
    #: certified lower bound of the smallest ratio, 0 if no threshold was accepted
    rho_lo: float = 0.0
    warning: str = ""


class Problem:
    """A graph with lenses on a session, with samples drawn on demand.

    Up to ``array_edges`` edges the graph is broadcast as arrays; beyond, it stays a table and searches are joins. Sets
    are gathered while their expected number of node entries stays below ``gather``, and stay tables beyond. All forms
    give the same samples and the same picks."""

    def __init__(self, spark: SparkSession, graph: Graph | None, lenses: Lenses | None, seed: int = 42, share: str = "lens", model: str = "ic", arrays: Arrays | None = None, array_edges: int = ARRAY_EDGES, gather: int = GATHER):
        self.spark, self.seed, self.share, self.model, self.gather = spark, seed, share, model, gather
        self.graph, self.tables = graph, lenses
        if arrays is None:
            try:
                arrays = Arrays.of(graph, lenses, array_edges)
            except TooLarge:
                arrays = Arrays.frame(lenses)
        self.arrays = arrays
        self.joins = arrays.csr is None
        self.shared = None if self.joins else spark.sparkContext.broadcast(arrays)
        self.lenses = arrays.lens_ids
        self.n = graph.nodes.count() if self.joins else arrays.csr.n
        self.refs: dict[int, float] = {}
        self.greedy_values: dict[int, float] = {}
        self.used_streams: set[int] = set()
        self.groups = self.stored = 0
        self.entries: float | None = None

    def stream(self, *parts: int) -> int:
        """A stream number for a purpose; each may be used once."""
        s = stream_number(*parts)
        if s in self.used_streams:
            raise ValueError(f"stream {parts} is in use")
        self.used_streams.add(s)
        return s

    def collection(self, stream: int, anchors: list[int] | None = None, weights: np.ndarray | None = None) -> Collection:
        return Collection(self, stream, anchors, weights)

    def ref_list(self) -> tuple[float, ...]:
        return tuple(self.refs[q] for q in self.lenses)

    def single(self, lens: int) -> Problem:
        """The same problem with one lens."""
        one = self.tables and Lenses(self.tables.members.where(F.col("lens_id") == lens), self.tables.comms.where(F.col("lens_id") == lens))
        p = Problem(self.spark, self.graph, one, self.seed, self.share, self.model, self.arrays.restricted(lens), gather=self.gather)
        p.used_streams = self.used_streams
        return p

    def draw(self, lo: int, hi: int, stream: int, anchors: list[int] | None) -> DataFrame:
        """Sets of samples lo..hi-1 in the long form."""
        if self.joins:
            picked = self.spark.createDataFrame([(int(a),) for a in anchors], "node_id long") if anchors else None
            return sample_join(self.spark, self.graph, self.tables, lo, hi, self.seed, stream, picked, self.share, self.model)
        return long_form(self.compact(lo, hi, stream, anchors))

    def compact(self, lo: int, hi: int, stream: int, anchors: list[int] | None) -> DataFrame:
        return sample_array(self.spark, self.arrays, lo, hi, self.seed, stream, anchors, self.share, self.model, self.shared)

    def gathers(self, theta: int) -> bool:
        """Whether ``theta`` groups surely or by twice their expected size fit the driver; asked before anything is collected."""
        if self.joins:
            return False
        if theta * len(self.arrays.size) * self.n <= self.gather:
            return True
        if self.entries is None:
            pilot = 32
            total = self.compact(0, pilot, stream_number(63, 0, 0), None).agg(F.sum(F.size("nodes"))).first()[0] or 0
            # a set takes the room of an entry beside its nodes
            self.entries = total / pilot + len(self.arrays.size)
        return 2 * theta * self.entries <= self.gather


def stream_number(*parts: int) -> int:
    s = 0
    for p in parts:
        s = s * 64 + p + 1
    return s


class Collection:
    """A growing collection of groups: a doubling draws the missing index range only."""

    def __init__(self, problem: Problem, stream: int, anchors: list[int] | None, weights: np.ndarray | None):
        self.p, self.stream, self.anchors, self.weights = problem, stream, anchors, weights
        self.theta, self.parts, self.sets, self.rows = 0, [], None, None

    def upto(self, theta: int) -> ArraySets | StoredSets:
        if theta <= self.theta:
            return self.sets
        p, lo = self.p, self.theta
        if self.rows is None and p.gathers(theta):
            part = ArraySets.packed(p.arrays, p.compact(lo, theta, self.stream, self.anchors).drop("i").toArrow())
            p.stored += len(part[2])
            self.sets = None
            self.sets = ArraySets.gather(p.arrays, [*self.parts, part], theta, self.weights)
            self.parts = [self.sets.pack()]
        else:
            new = cut(p.draw(lo if self.rows is not None else 0, theta, self.stream, self.anchors))
            self.parts, self.rows = [], new if self.rows is None else self.rows.unionByName(new)
            p.stored += new.where("not hit_anchor").count()
            self.sets = StoredSets(self.rows, p.spark, p.arrays, theta, self.weights)
        p.groups += theta - lo
        self.theta = theta
        return self.sets


def _widths(a: Arrays) -> np.ndarray:
    w = a.width()
    return np.array([w[q] for q in a.lens_ids])


def _lows(value: np.ndarray, theta: int, delta: float, width: np.ndarray, scale: str) -> np.ndarray:
    return np.array([bounds.lower(v * theta, theta, delta, w if scale == "unit" else 1.0) for v, w in zip(value, width, strict=True)])


def _highs(value: np.ndarray, theta: int, delta: float, width: np.ndarray, scale: str) -> np.ndarray:
    return np.array([bounds.upper(v * theta, theta, delta, w if scale == "unit" else 1.0) for v, w in zip(value, width, strict=True)])


def _looks(start: int, cap: float) -> int:
    return max(1, math.ceil(math.log2(max(cap / start, 1))) + 1)


#: Groups beyond which no search goes on, whatever the caps of the theory say.
FAR = 1 << 40


def single_lens_select(p: Problem, lens: int, size: int, k: int, eps: float = 0.1, delta: float = 0.05, max_groups: int | None = 4000, purpose: int = 1, start: int = 256) -> tuple[list[int], float, bool]:
    """(seeds, estimated value, certified) for one lens: doubling until lower over upper passes the goal.

    The goal is that of greedy for ``size`` seeds against the best ``k``. Without ``max_groups`` it is always met."""
    one = p.single(lens)
    r1, r2 = one.collection(p.stream(purpose, lens, 0)), one.collection(p.stream(purpose, lens, 1))
    width = _widths(one.arrays)
    goal = 1 - math.exp(-size / k) - eps
    cap = max_groups or FAR
    theta, looks = min(start, cap), _looks(start, cap)
    while True:
        g = r1.upto(theta).greedy(size, Objective("lens"), k=k)
        value = r2.upto(theta).value(g.picks)
        lo, hi = _lows(value, theta, delta / (2 * looks), width, "unit")[0], _highs(g.upper, theta, delta / (2 * looks), width, "unit")[0]
        if lo >= goal * hi or theta >= cap:
            p.groups, p.stored = p.groups + one.groups, p.stored + one.stored
            return g.picks, float(value[0]), bool(lo >= goal * hi)
        theta = min(2 * theta, cap)


def reference(p: Problem, k: int, eps: float = 0.1, delta: float = 0.05, max_groups: int | None = 4000, start: int = 256) -> dict[int, float]:
    """Reference values of all lenses, kept in ``p``: the greedy size-k value over 1 - 1/e. Not counted as cost."""
    groups, stored = p.groups, p.stored
    for q in p.lenses:
        _, value, _ = single_lens_select(p, q, k, k, eps, delta, max_groups, purpose=2, start=start)
        p.greedy_values[q] = value
        p.refs[q] = max(value, 1e-12) / bounds.ONE_MINUS_1_E
    p.groups, p.stored = groups, stored
    return p.refs


def reference_exact(spark: SparkSession, edges: list[tuple[int, int, float]], nodes: list[int], weight: dict[int, dict[int, float]], k: int) -> dict[int, tuple[list[int], float]]:
    """(best size-k set, value) of each lens by all sets and all live-edge subsets, where reaching a node is worth its
    ``weight`` in the lens (linear form). For at most 12 nodes and 16 edges."""
    if len(nodes) > 12:
        raise ValueError("only for at most 12 nodes")
    best: dict[int, tuple[list[int], float]] = {}
    for own in itertools.combinations(sorted(nodes), k):
        chance = {r["node_id"]: r["p"] for r in spread_exact(spark, edges, list(own), nodes).groupBy("node_id").agg(F.sum("probability").alias("p")).collect()}
        for q, w in weight.items():
            value = sum(w[v] * chance.get(v, 0.0) for v in nodes)
            if q not in best or value > best[q][1] + 1e-12:
                best[q] = (list(own), value)
    return best


@dataclass
class Settings:
    k: int
    eps: float = 0.1
    delta: float = 0.05
    #: None: only the caps of the theory, so that every verdict is sound
    max_groups: int | None = None
    start: int = 256
    scale: str = "unit"
    anchors: bool = True
    #: the anchor phase gives up, without anchors, beyond so many groups; no verdict rests on it. None: its cap
    anchor_groups: int | None = 1024
    tie: str = "ratio"

    def size(self, lenses: int) -> int:
        return bounds.saturated(self.k, lenses, self.eps)


def floors(p: Problem, s: Settings, c: float) -> bounds.Floors:
    """Lower bounds from the best size-k set when nothing spreads, in the units of the bounds: what the caps need."""
    refs, width = np.array(p.ref_list()), _widths(p.arrays) if s.scale == "unit" else np.ones(len(p.lenses))
    if p.joins:
        table = p.spark.createDataFrame([(q, float(r)) for q, r in p.refs.items()], "lens_id int, ref double")
        best = p.spark.createDataFrame([(v,) for v in no_spread_set(p.tables.members, p.tables.comms, table, s.k, c)], "node_id long")
        rows = p.tables.members.join(F.broadcast(best), "node_id").join(F.broadcast(p.tables.comms), ["lens_id", "comm_id"])
        got = {r["lens_id"]: r["v"] for r in rows.groupBy("lens_id").agg((F.sum("alpha_ppm") / 1e6).alias("v")).collect()}
        own = np.array([got.get(q, 0.0) for q in p.lenses])
    else:
        alone = p.arrays.alone()
        own = alone[np.argsort(-(alone / refs).sum(1), kind="stable")[: s.k]].sum(0)
    return bounds.floors(own, refs, width, s.eps, c)


@dataclass
class Bound:
    """Seeds of one threshold with bounds of the surrogate, and how the phase ended: 'ratio' (lower over upper reached
    the goal), 'outer' (the threshold is accepted), 'below' (even the best set of size k stays below the threshold in some
    lens), 'estimate' (the theory's cap, then the sequential rule), 'cap' (max_groups ran out: no verdict)."""

    seeds: list[int]
    h_lo: float
    h_hi: float
    how: str

    @property
    def sound(self) -> bool:
        return self.how != "cap"


def anchor_phase(p: Problem, s: Settings, c: float, split: bounds.Split, round_: int, cap: float) -> tuple[list[int], bool]:
    """An ordered prefix that surely has its share of the best size-k value, and whether that was confirmed."""
    obj, width = Objective("surrogate", p.ref_list(), c), _widths(p.arrays)
    cap = int(min(cap, s.max_groups or FAR, s.anchor_groups or FAR))
    refs, theta = list(p.ref_list()), min(s.start, cap)
    looks = _looks(theta, cap)
    r1 = p.collection(p.stream(3, round_, 0))
    prefix: list[int] = []
    look = 0
    while True:
        g = r1.upto(theta).greedy(s.k, obj, k=s.k)
        h_hi = bounds.cut_sum(list(_highs(g.upper, theta, split.d1 / (3 * looks), width, s.scale)), refs, c)
        prefix = []
        for a in range(len(g.picks), 0, -1):
            h_lo = bounds.cut_sum(list(_lows(g.values[a], theta, split.d1 / (6 * looks), width, s.scale)), refs, c)
            if h_lo >= bounds.anchor_goal(a, s.k, split.e3) * h_hi:
                prefix = g.picks[:a]
                break
        if prefix:
            r2 = p.collection(p.stream(3, round_, 1 + look), prefix)
            for t in (theta, min(4 * theta, cap)):
                h_lo = bounds.cut_sum(list(_lows(r2.upto(t).value([]), t, split.d1 / (6 * looks), width, s.scale)), refs, c)
                if h_lo >= bounds.anchor_goal(len(prefix), s.k, split.e3) * h_hi:
                    return prefix, True
        # A threshold that no set of size k reaches is refused by the next phase anyway; anchors would not help it.
        if theta >= cap or h_hi < c * len(p.lenses) * (1 - 1e-9):
            return [], False
        theta, look = min(2 * theta, cap), look + 1


def completion_phase(p: Problem, s: Settings, c: float, split: bounds.Split, round_: int, anchors: list[int], size: int, cap: float) -> Bound:
    """All seeds with the certified bounds of the surrogate.

    Bounds hold at every look together, so a verdict may be read off at any of them. When the theory's cap is reached
    without one, the value is estimated anew by the sequential rule."""
    obj, width, refs = Objective("surrogate", p.ref_list(), c), _widths(p.arrays), list(p.ref_list())
    r1, r2 = p.collection(p.stream(4, round_, 0), anchors), p.collection(p.stream(4, round_, 1), anchors)
    most = int(min(cap, s.max_groups or FAR))
    theta = min(s.start, most)
    looks = _looks(theta, most)
    beta, lenses = size / s.k, len(p.lenses)
    while True:
        # Sets that meet an anchor are flagged, so the anchors' own coverage is there from the start.
        g = r1.upto(theta).greedy(size - len(anchors), obj, start=anchors, k=s.k)
        seeds = anchors + g.picks
        h_hi = bounds.cut_sum(list(_highs(g.upper, theta, split.d2 / (3 * looks), width, s.scale)), refs, c)
        h_lo = bounds.cut_sum(list(_lows(r2.upto(theta).value(seeds), theta, split.d2 / (3 * looks), width, s.scale)), refs, c)
        if h_lo >= bounds.outer_goal(c, lenses, s.eps):
            return Bound(seeds, h_lo, h_hi, "outer")
        if h_lo >= bounds.completion_goal(beta, split.eps0) * h_hi:
            return Bound(seeds, h_lo, h_hi, "ratio")
        if h_hi < c * lenses * (1 - 1e-9):
            return Bound(seeds, h_lo, h_hi, "below")
        if theta >= most:
            break
        theta = min(2 * theta, most)
    value, _, done = stopping_estimate(p, seeds, c, split.e3, split.d2, (8, round_), most)
    return Bound(seeds, max(h_lo, value / (1 + split.e3)) if done else h_lo, h_hi, "estimate" if done and most >= cap else "cap")


def two_phase_select(p: Problem, s: Settings, c: float, round_: int = 0) -> Bound:
    lenses = len(p.lenses)
    size = min(s.size(lenses), p.n)
    low = floors(p, s, c)
    split = bounds.split(lenses, s.eps, s.delta, low.h_min)
    first = bounds.theta_anchor(p.n, min(s.k, p.n), lenses, split.e1, split.d1, low.sigma_max, low.sigma_min)
    anchors = anchor_phase(p, s, c, split, round_, first)[0] if s.anchors else []
    cap = bounds.theta_completion(p.n, len(anchors), size, s.k, lenses, split.e1, split.d2, low.sigma_max, low.sigma_min)
    return completion_phase(p, s, c, split, round_, anchors, size, cap)


def saturation_search(p: Problem, s: Settings) -> Result:
    """Bisect the threshold; the last set whose certified value passes is the result.

    It is certified if a threshold was accepted and every refused one has a sound verdict."""
    if not p.refs:
        reference(p, s.k, s.eps, s.delta, s.max_groups, s.start)
    groups, stored, began = p.groups, p.stored, time.perf_counter()
    lo, hi, lenses = 0.0, 1.0, len(p.lenses)
    out, sound = Result([]), True
    for r in range(bounds.rounds(s.eps)):
        if hi - lo < s.eps:
            break
        c = (lo + hi) / 2
        before = p.groups
        b = two_phase_select(p, s, c, r)
        need = bounds.outer_goal(c, lenses, s.eps)
        ok = b.h_lo >= need
        out.trace.append({"round": r, "c": c, "c_lo": lo, "c_hi": hi, "h_lo": float(b.h_lo), "h_hi": float(b.h_hi), "need": need, "ok": bool(ok), "how": b.how, "groups": p.groups - before, "certified": bool(ok or b.sound)})
        out.uncertified = b.seeds
        if ok:
            lo, out.seeds = c * (1 - s.eps / 3), b.seeds
        else:
            hi, sound = c, sound and b.sound
    out.rho_lo, out.certified = lo, bool(out.seeds) and sound
    if lo < s.eps / bounds.ONE_MINUS_1_E:
        out.warning = f"the certified score {lo:.3f} is below eps / (1 - 1/e): eps is too large for this input, a set without any search may do as well"
    if not sound:
        out.warning = (out.warning + "; " if out.warning else "") + "a threshold was refused because max_groups ran out, so a higher score may be within reach"
    out.groups, out.stored, out.seconds = p.groups - groups, p.stored - stored, time.perf_counter() - began
    return out


def incremental_select(p: Problem, s: Settings, c: float, round_: int = 40) -> Result:
    """Grow the set one by one until the certified value passes the outer goal: no fixed budget (an ablation)."""
    began, groups = time.perf_counter(), p.groups
    obj, width, refs, theta = Objective("surrogate", p.ref_list(), c), _widths(p.arrays), list(p.ref_list()), s.max_groups or 4000
    g = p.collection(p.stream(6, round_, 0)).upto(theta).greedy(min(s.size(len(p.lenses)), p.n), obj)
    r2 = p.collection(p.stream(6, round_, 1)).upto(theta)
    for a in range(1, len(g.picks) + 1):
        if bounds.cut_sum(list(_lows(r2.value(g.picks[:a]), theta, s.delta / len(g.picks), width, s.scale)), refs, c) >= bounds.outer_goal(c, len(p.lenses), s.eps):
            return Result(g.picks[:a], True, p.groups - groups, p.stored, time.perf_counter() - began)
    return Result(g.picks, False, p.groups - groups, p.stored, time.perf_counter() - began)


def minimize_seeds(p: Problem, s: Settings, target: float, round_: int = 50) -> Result:
    """The smallest greedy set whose certified ratios reach ``target`` in every lens."""
    began, groups = time.perf_counter(), p.groups
    obj, width, theta = Objective("surrogate", p.ref_list(), target), _widths(p.arrays), s.max_groups or 4000
    g = p.collection(p.stream(7, round_, 0)).upto(theta).greedy(p.n, obj)
    r2 = p.collection(p.stream(7, round_, 1)).upto(theta)
    lo, hi = 1, len(g.picks)

    def enough(a: int) -> bool:
        return bool((_lows(r2.value(g.picks[:a]), theta, s.delta / math.ceil(math.log2(len(g.picks) + 1)), width, s.scale) / np.array(p.ref_list())).min() >= target)

    if not enough(hi):
        return Result(g.picks, False, p.groups - groups)
    while lo < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if enough(mid) else (mid + 1, hi)
    return Result(g.picks[:lo], True, p.groups - groups, p.stored, time.perf_counter() - began)


def stopping_estimate(p: Problem, seeds: list[int], c: float, r: float, d: float, purpose: tuple[int, ...] = (8, 0), most: int = 100_000) -> tuple[float, int, bool]:
    """(estimate, groups, done) of the surrogate by the sequential rule: samples in [0, 1] are added until the total of every
    lens reaches a fixed number, so rare successes simply take longer. Not done if ``most`` groups can't reach it."""
    width, refs = _widths(p.arrays), np.array(p.ref_list())
    goal, theta = bounds.stopping_total(r, d / len(refs)), 256
    col = p.collection(p.stream(*purpose, 0))
    if goal > most:  # a sample adds at most 1
        return 0.0, 0, False
    while True:
        value = col.upto(theta).value(seeds)
        if (value / width).min() * theta >= goal or theta >= most:
            return float(np.minimum(value / refs, c).sum()), theta, bool((value / width).min() * theta >= goal)
        theta = min(2 * theta, most)


def measure(p: Problem, graph_nodes: DataFrame, lenses: Lenses, seeds: list[int], runs: int = 500, stream: int = 900) -> tuple[float, dict[int, float]]:
    """(rho, ratio of each lens) by forward simulation, apart from all samples."""
    from fairseed.functions.fair import sigma

    if not seeds:
        return 0.0, dict.fromkeys(p.lenses, 0.0)
    state = p.seed * 1000 + stream
    if p.joins:
        got = cascade(p.graph.edges, p.spark.createDataFrame([(int(v),) for v in seeds], "node_id long"), runs, state, p.model)
    else:
        got = reach(p.spark, p.arrays.csr, seeds, 0, runs, state, p.model)
    x = got.groupBy("node_id").agg((F.count("*") / F.lit(float(runs))).alias("p")).join(lenses.members, "node_id").groupBy("lens_id", "comm_id").agg(F.sum("p").alias("x"))
    ratio = {r["lens_id"]: r["sigma"] / p.refs[r["lens_id"]] for r in sigma(x, lenses.comms).collect()}
    return min(ratio.values()), ratio
