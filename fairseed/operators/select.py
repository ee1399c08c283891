"""Greedy selection over sampled sets.

``greedy_cover`` works on the long form as DataFrames, step by step ('naive') or in batches ('lazy'), and keeps
nothing about sets in the driver. ``ArraySets`` is the kernel for collections whose size has been checked.
Both break ties alike: objective gain, then the sum of untruncated gains, then the smallest node.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fairseed.functions.coin import base, with_coin
from fairseed.operators.rr import Arrays

#: Node entries of a collection up to which it is gathered for the array kernel.
GATHER = 64_000_000
#: Entries that are worked on at once.
SLICE = 1 << 20
SCALE = 1e9


@dataclass(frozen=True)
class Objective:
    """kind: 'surrogate' (cut-off c), 'lens' (one lens), 'mean' (sum over lenses), 'ratio' (smallest ratio)."""

    kind: str
    refs: tuple[float, ...] = ()
    c: float = 1.0
    lens: int = 0

    @property
    def submodular(self) -> bool:
        return self.kind != "ratio"

    def gains(self, now: np.ndarray, more: np.ndarray) -> np.ndarray:
        """Gains of candidates: ``now`` has the value of each lens, ``more`` a row of additions for each candidate."""
        if self.kind == "lens":
            return more[:, self.lens]
        if self.kind == "mean":
            return more.sum(1)
        d = np.array(self.refs)
        if self.kind == "surrogate":
            return np.minimum((now + more) / d, self.c).sum(1) - np.minimum(now / d, self.c).sum()
        return ((now + more) / d).min(1) - (now / d).min()

    def spare(self, more: np.ndarray) -> np.ndarray:
        """What decides between equal gains."""
        return (more / np.array(self.refs)).sum(1) if self.refs else more.sum(1)

    def best(self, now: np.ndarray, more: np.ndarray, ids: np.ndarray, allowed: np.ndarray) -> int:
        g = np.where(allowed, np.rint(self.gains(now, more) * SCALE), -np.inf)
        top = np.flatnonzero(g == g.max())
        s = np.rint(self.spare(more[top]) * SCALE)
        top = top[s == s.max()]
        return int(top[ids[top].argmin()])


@dataclass
class Greedy:
    picks: list[int]
    values: np.ndarray  # lens values after 0, 1, ... picks
    upper: np.ndarray = field(default_factory=lambda: np.zeros(0))  # upper bounds of the best size-k coverage by lens


class ArraySets:
    """A gathered collection: sets with their community, and the nodes of each, four bytes an entry. The sets of each node are
    listed, in as many bytes again, when greedy selection first asks for them; values of given seeds never do."""

    def __init__(self, arrays: Arrays, comm: np.ndarray, at: np.ndarray, node: np.ndarray, hit: np.ndarray, theta: int, weights: np.ndarray | None = None):
        self.a, self.theta, self.hit = arrays, theta, hit
        self.comm, self.at, self.node = comm, at, node.astype(np.int32 if arrays.csr.n < 1 << 31 else np.int64, copy=False)
        self.lens_of = np.searchsorted(arrays.lens_ids, arrays.lens)
        #: weight of a covered set of each community, in units of lens value
        self.w = (arrays.size * arrays.ppm / 1e6 if weights is None else weights) / max(theta, 1)
        self._index = None

    @staticmethod
    def packed(arrays: Arrays, t: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(community, number of nodes, node positions, flag) of compact sets, by arrays without an object for each."""
        lens, comm = t.column("lens_id").to_numpy(), t.column("comm_id").to_numpy()
        j = np.zeros(len(lens), np.int32)
        for q in arrays.lens_ids:
            own, known = lens == q, arrays.comm[arrays.lens == q]
            j[own] = np.searchsorted(arrays.lens, q) + np.searchsorted(known, comm[own])
        offsets = [c.offsets.to_numpy() for c in t.column("nodes").chunks]
        count = np.concatenate([np.zeros(0, np.int32), *[np.diff(o) for o in offsets]])
        node, at = np.empty(int(count.sum(dtype=np.int64)), np.int32 if arrays.csr.n < 1 << 31 else np.int64), 0
        for c, o in zip(t.column("nodes").chunks, offsets, strict=True):
            flat = c.values.to_numpy()[o[0] : o[-1]]
            for lo in range(0, len(flat), SLICE):
                part = flat[lo : lo + SLICE]
                node[at + lo : at + lo + len(part)] = arrays.csr.position(part)
            at += len(flat)
        return j, count, node, t.column("hit_anchor").to_numpy()

    def pack(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        return self.comm, np.diff(self.at).astype(np.int32), self.node, self.hit

    @classmethod
    def gather(cls, arrays: Arrays, compact: list, theta: int, weights: np.ndarray | None = None) -> ArraySets:
        """From compact sets, packed, as Arrow tables or as DataFrames; refuses, before it collects, what is larger than ``GATHER`` node entries."""
        frames = [c for c in compact if isinstance(c, DataFrame)]
        if frames and sum(c.agg(F.coalesce(F.sum(F.size("nodes")), F.lit(0))).first()[0] for c in frames) > GATHER:
            raise MemoryError("too many node entries to gather; use StoredSets on the long form")
        packs = [c if isinstance(c, tuple) else cls.packed(arrays, c.select("lens_id", "comm_id", "nodes", "hit_anchor").toArrow() if isinstance(c, DataFrame) else c) for c in compact]
        comm, count, node, hit = (np.concatenate(x) if len(x) > 1 else x[0] for x in zip(*packs, strict=True))
        return cls(arrays, comm, np.concatenate([[0], np.cumsum(count, dtype=np.int64)]), node, hit, theta, weights)

    def _blocks(self, sets: np.ndarray) -> list[np.ndarray]:
        """``sets`` in their order, cut so that the entries of a part are about ``SLICE``."""
        upto = np.cumsum(self.at[sets + 1] - self.at[sets])
        return np.split(sets, np.unique(np.searchsorted(upto, np.arange(SLICE, int(upto[-1]) if len(upto) else 0, SLICE))))

    def _slices(self) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(first entry, set, node) of the entries, some sets at a time."""
        for lo, hi in itertools.pairwise(np.unique(np.concatenate([[0], np.searchsorted(self.at, np.arange(SLICE, len(self.node), SLICE)), [len(self.comm)]]))):
            yield int(self.at[lo]), np.repeat(np.arange(lo, hi), np.diff(self.at[lo : hi + 1])), self.node[self.at[lo] : self.at[hi]]

    @property
    def index(self) -> tuple[np.ndarray, np.ndarray]:
        """(sets by their nodes, where those of a node start)."""
        if self._index is None:
            sets = max(len(self.comm), 1)
            key = np.empty(len(self.node), np.int64)
            for at, own, node in self._slices():
                key[at : at + len(own)] = node.astype(np.int64) * sets + own
            key.sort()
            by_node = np.empty(len(key), np.int32 if sets < 1 << 31 else np.int64)
            for lo in range(0, len(key), SLICE):
                by_node[lo : lo + SLICE] = key[lo : lo + SLICE] % sets
            del key
            self._index = by_node, np.concatenate([[0], np.cumsum(np.bincount(self.node, minlength=self.a.csr.n))])
        return self._index

    def value(self, seeds: list[int]) -> np.ndarray:
        """Estimated lens values of a seed set that holds all anchors."""
        on = self.hit.copy()
        if seeds:
            mine = np.zeros(self.a.csr.n, bool)
            mine[self.a.csr.position(np.array(seeds, np.int64))] = True
            for lo in range(0, len(self.node), SLICE):
                on[np.searchsorted(self.at, lo + np.flatnonzero(mine[self.node[lo : lo + SLICE]]), side="right") - 1] = True
        return np.bincount(self.lens_of[self.comm[on]], self.w[self.comm[on]], len(self.a.lens_ids))

    def greedy(self, size: int, objective: Objective, start: list[int] | None = None, k: int = 0) -> Greedy:
        """Pick ``size`` nodes; with ``k`` also bound the best size-k coverage of each lens from the prefixes.

        The start counts as picked, its sets as covered. Marginal sums are kept for all nodes and lenses and
        lowered as sets become covered, so the whole run reads each node entry once."""
        n, lenses = self.a.csr.n, len(self.a.lens_ids)
        covered = self.hit.copy()
        lens_of_set = self.lens_of[self.comm]
        more = np.zeros(n * lenses)
        for _, own, node in self._slices():
            live = ~covered[own]
            own = own[live]
            np.add.at(more, node[live].astype(np.int64) * lenses + lens_of_set[own], self.w[self.comm[own]])
        more = more.reshape(n, lenses)
        by_node, node_at = self.index
        now = np.bincount(lens_of_set[covered], self.w[self.comm[covered]], lenses)
        allowed = np.ones(n, bool)
        picks: list[int] = []
        values, upper = [now.copy()], np.full(lenses, np.inf)

        def take(v: int) -> None:
            nonlocal now
            sets = by_node[node_at[v] : node_at[v + 1]]
            sets = sets[~covered[sets]]
            covered[sets] = True
            allowed[v] = False
            now = now + np.bincount(lens_of_set[sets], self.w[self.comm[sets]], lenses)
            for own in self._blocks(sets):
                count = self.at[own + 1] - self.at[own]
                row = np.repeat(np.arange(len(own)), count)
                entry = np.repeat(self.at[own] - np.cumsum(count) + count, count) + np.arange(len(row))
                np.subtract.at(more, (self.node[entry], lens_of_set[own][row]), self.w[self.comm[own]][row])

        def bound() -> None:
            top = np.partition(more, n - min(k, n), axis=0)[n - min(k, n) :] if n else more
            np.minimum(upper, now + np.maximum(top, 0).sum(0), out=upper)

        for s in start or ():
            take(int(self.a.csr.position(np.array([s]))[0]))
        if start:
            values = [now.copy()]
        for step in range(min(size, int(allowed.sum()))):
            if k and (step & (step - 1)) == 0:
                bound()
            np.maximum(more, 0, out=more)
            v = objective.best(now, more, self.a.csr.ids, allowed)
            take(v)
            picks.append(int(self.a.csr.ids[v]))
            values.append(now.copy())
        if k:
            bound()
        return Greedy(picks, np.array(values), upper)


# ---- DataFrame forms ---------------------------------------------------------------------------------
KEY = ["i", "lens_id", "comm_id"]


def gains(rows: DataFrame, comms: DataFrame) -> DataFrame:
    """(node_id, lens_id, gain): integer sums of alpha_ppm * n over the sets that hold a node."""
    w = (F.col("alpha_ppm").cast("bigint") * F.col("n")).cast("bigint")
    return rows.where("not hit_anchor").join(F.broadcast(comms), ["lens_id", "comm_id"]).groupBy("node_id", "lens_id").agg(F.sum(w).alias("gain"))


def covered(rows: DataFrame, seeds: DataFrame) -> DataFrame:
    return rows.join(F.broadcast(seeds), "node_id", "left_semi").select(*KEY).distinct()


def _table(g: DataFrame, lens_ids: list[int], theta: int):
    pivot = g.groupBy("node_id").pivot("lens_id", lens_ids).agg(F.first("gain"))
    return pivot.select("node_id", F.array(*[F.coalesce(F.col(str(q)), F.lit(0)) / F.lit(1e6 * theta) for q in lens_ids]).alias("g"))


def greedy_cover(rows: DataFrame, comms: DataFrame, size: int, objective: Objective, theta: int, mode: str = "naive", batch: int = 64, start: list[int] | None = None) -> list[int]:
    """Greedy on the long form; only candidate gains and picked ids come to the driver.

    'naive' takes one pick a job. 'lazy' takes the ``batch`` best candidates with the overlaps among them and picks
    as long as none outside can be better; that needs gains that only fall. The start counts as picked already."""
    if mode == "lazy" and not objective.submodular:
        raise ValueError("batches need a submodular objective")
    spark = rows.sparkSession
    lens_ids = sorted(r["lens_id"] for r in comms.select("lens_id").distinct().collect())
    flags = rows.where("hit_anchor").join(F.broadcast(comms), ["lens_id", "comm_id"]).groupBy("lens_id").agg(F.sum(F.col("alpha_ppm").cast("bigint") * F.col("n")).alias("s"))
    found = {r["lens_id"]: r["s"] / (1e6 * theta) for r in flags.collect()}
    now = np.array([found.get(q, 0.0) for q in lens_ids])
    picks: list[int] = []
    rest = rows.where("not hit_anchor")
    if start:
        first = spark.createDataFrame([(int(v),) for v in start], "node_id long")
        own = covered(rest, first).join(F.broadcast(comms), ["lens_id", "comm_id"]).groupBy("lens_id").agg(F.sum(F.col("alpha_ppm").cast("bigint") * F.col("n")).alias("s"))
        met = {r["lens_id"]: r["s"] / (1e6 * theta) for r in own.collect()}
        now = now + np.array([met.get(q, 0.0) for q in lens_ids])
        rest = rest.join(covered(rest, first), KEY, "left_anti")
    d = objective.refs

    def column(g) -> tuple:
        x = [g[k] for k in range(len(lens_ids))]
        spare = sum((x[k] / (d[k] if d else 1.0) for k in range(len(x))), F.lit(0.0))
        if objective.kind == "lens":
            return x[objective.lens], spare
        if objective.kind == "mean":
            return sum(x, F.lit(0.0)), spare
        if objective.kind == "surrogate":
            return sum((F.least((float(now[k]) + x[k]) / d[k], F.lit(objective.c)) - min(float(now[k]) / d[k], objective.c) for k in range(len(x))), F.lit(0.0)), spare
        terms = [(float(now[k]) + x[k]) / d[k] for k in range(len(x))]
        return (F.least(*terms) if len(terms) > 1 else terms[0]) - float(min(now / np.array(d))), spare

    while len(picks) < size:
        seeds = spark.createDataFrame([(p,) for p in picks], "node_id long")
        open_ = rest.join(covered(rest, seeds), KEY, "left_anti") if picks else rest
        table = _table(gains(open_, comms), lens_ids, theta)
        gain, spare = column(F.col("g"))
        ranked = table.withColumns({"gain": F.round(gain * SCALE), "spare": F.round(spare * SCALE)}).orderBy(F.desc("gain"), F.desc("spare"), "node_id")
        top = ranked.limit(1 if mode == "naive" else batch + 1).collect()
        if not top:
            break
        if mode == "naive":
            picks.append(top[0]["node_id"])
            now = now + np.array(top[0]["g"])
            continue
        outside = (top[batch]["gain"], top[batch]["spare"]) if len(top) > batch else None
        ids = np.array([r["node_id"] for r in top[:batch]])
        cand = spark.createDataFrame([(int(v),) for v in ids], "node_id long")
        # Sets that hold the same candidates are one pattern; only weights of patterns come back.
        patterns = open_.join(F.broadcast(cand), "node_id", "left_semi").groupBy(*KEY).agg(F.sort_array(F.collect_set("node_id")).alias("who")).join(F.broadcast(comms), ["lens_id", "comm_id"]).groupBy("who", "lens_id").agg(F.sum(F.col("alpha_ppm").cast("bigint") * F.col("n")).alias("w")).collect()
        at = {int(v): k for k, v in enumerate(ids)}
        sets = [([at[v] for v in r["who"]], lens_ids.index(r["lens_id"]), r["w"] / (1e6 * theta)) for r in patterns]
        alive, allowed = [True] * len(sets), np.ones(len(ids), bool)
        first = True
        while len(picks) < size and allowed.any():
            more = np.zeros((len(ids), len(lens_ids)))
            for ok, (who, q, w) in zip(alive, sets, strict=True):
                if ok:
                    more[who, q] += w
            v = objective.best(now, more, ids, allowed)
            mine = (np.rint(objective.gains(now, more[v : v + 1])[0] * SCALE), np.rint(objective.spare(more[v : v + 1])[0] * SCALE))
            # Equal ranks may hide a smaller id outside, so only a clear lead counts after the first pick.
            if not first and outside is not None and mine <= outside:
                break
            first = False
            picks.append(int(ids[v]))
            now, allowed[v] = now + more[v], False
            alive = [ok and v not in who for ok, (who, _, _) in zip(alive, sets, strict=True)]
    return picks


class StoredSets:
    """A collection that stays a table in the long form, with the same answers as ``ArraySets``."""

    def __init__(self, rows: DataFrame, spark, arrays: Arrays, theta: int, weights: np.ndarray | None = None):
        self.rows, self.spark, self.theta, self.lens_ids = rows, spark, theta, arrays.lens_ids
        ppm = arrays.ppm if weights is None else np.rint(weights / arrays.size * 1e6).astype(np.int64)
        table = [(int(q), int(c), int(n), int(a)) for q, c, n, a in zip(arrays.lens, arrays.comm, arrays.size, ppm, strict=True)]
        self.comms = spark.createDataFrame(table, "lens_id int, comm_id long, n long, alpha_ppm int")

    def _by_lens(self, found: DataFrame, *keys: str) -> dict:
        w = F.col("alpha_ppm").cast("bigint") * F.col("n")
        got = found.join(F.broadcast(self.comms), ["lens_id", "comm_id"]).groupBy(*keys, "lens_id").agg(F.sum(w).alias("s")).collect()
        return {tuple(r[:-1]): r["s"] / (1e6 * self.theta) for r in got}

    def _seeds(self, seeds: list[int]) -> DataFrame:
        return self.spark.createDataFrame([(int(v), k) for k, v in enumerate(seeds)], "node_id long, rank int")

    def value(self, seeds: list[int]) -> np.ndarray:
        met = covered(self.rows.where("not hit_anchor"), self._seeds(seeds).select("node_id")).unionByName(self.rows.where("hit_anchor").select(*KEY).distinct())
        got = self._by_lens(met)
        return np.array([got.get((q,), 0.0) for q in self.lens_ids])

    def greedy(self, size: int, objective: Objective, start: list[int] | None = None, k: int = 0) -> Greedy:
        picks = greedy_cover(self.rows, self.comms, size, objective, self.theta, "lazy" if objective.submodular else "naive", start=start)
        dated = self.rows.where("not hit_anchor").join(F.broadcast(self._seeds([*(start or ()), *picks])), "node_id").groupBy(*KEY).agg(F.min("rank").alias("rank"))
        begin = len(start or ())
        step = self._by_lens(dated.select(*KEY, F.greatest(F.col("rank") + 1 - begin, F.lit(0)).alias("step")), "step")
        flags = self._by_lens(self.rows.where("hit_anchor").select(*KEY).distinct())
        values = np.zeros((len(picks) + 1, len(self.lens_ids)))
        for (at, q), v in step.items():
            values[at:, self.lens_ids.index(q)] += v
        values += np.array([flags.get((q,), 0.0) for q in self.lens_ids])
        upper = np.full(len(self.lens_ids), np.inf)
        if k:
            # Like the kernel: the bound is read off at the powers of two and at the end.
            at = sorted({0, len(picks), *(1 << j for j in range(len(picks).bit_length()) if 1 << j < len(picks))})
            open_ = self.rows.where("not hit_anchor")
            if start:
                open_ = open_.join(covered(open_, self._seeds(start).select("node_id")), KEY, "left_anti")
            own = self._seeds(picks).select((F.col("rank") + 1).alias("rank"), "node_id")
            got = {r["lens_id"]: r["lam_up"] / (1e6 * self.theta) for r in prefix_upper(open_, self.comms, own, k, at).collect()}
            upper = np.array([got.get(q, 0.0) for q in self.lens_ids]) + values[0]
        return Greedy(picks, values, upper)


def exhaustive(rows: DataFrame, comms: DataFrame, nodes: DataFrame, k: int, objective: Objective, theta: int, most: int = 200_000) -> tuple[list[int], float]:
    """(best set of k of ``nodes``, its objective) over sampled sets, by trying all; ties go to the first set in order.
    Refuses more than ``most`` sets."""
    ids = sorted(r["node_id"] for r in nodes.select("node_id").distinct().limit(most + 1).collect())
    if math.comb(len(ids), k) > most:
        raise ValueError(f"{math.comb(len(ids), k)} sets are too many to try")
    if k > len(ids):
        raise ValueError("fewer nodes than seeds")
    spark, lens_ids = rows.sparkSession, sorted(r["lens_id"] for r in comms.select("lens_id").distinct().collect())
    sets = spark.createDataFrame([(j, int(v)) for j, own in enumerate(itertools.combinations(ids, k)) for v in own], "combo int, node_id long")
    w = F.col("alpha_ppm").cast("bigint") * F.col("n")
    met = rows.where("not hit_anchor").join(F.broadcast(sets), "node_id").select("combo", *KEY).distinct().join(F.broadcast(comms), ["lens_id", "comm_id"]).groupBy("combo", "lens_id").agg(F.sum(w).alias("s")).collect()
    value = np.zeros((math.comb(len(ids), k), len(lens_ids)))
    for j, q, v in met:
        value[j, lens_ids.index(q)] = v / (1e6 * theta)
    score = np.rint(objective.gains(np.zeros(len(lens_ids)), value) * SCALE)
    best = int(score.argmax())
    return list(next(itertools.islice(itertools.combinations(ids, k), best, None))), float(objective.gains(np.zeros(len(lens_ids)), value[best : best + 1])[0])


def prefix_upper(rows: DataFrame, comms: DataFrame, seeds: DataFrame, k: int, at: list[int] | None = None) -> DataFrame:
    """(lens_id, lam_up) of ``seeds(rank, node_id)``, ranks from 1: over the prefixes of the lengths ``at`` (all if None) the
    coverage plus the k largest marginals, at the least. A set counts for the prefixes before the first seed that hits it."""
    w = (F.col("alpha_ppm").cast("bigint") * F.col("n")).cast("bigint")
    sets = rows.where("not hit_anchor").join(F.broadcast(comms), ["lens_id", "comm_id"]).withColumn("w", w)
    last = seeds.agg(F.coalesce(F.max("rank"), F.lit(0)).alias("last"))
    first = sets.join(F.broadcast(seeds), "node_id").groupBy(*KEY).agg(F.min("rank").alias("first"))
    dated = sets.join(first, KEY, "left").join(F.broadcast(last)).withColumn("first", F.coalesce("first", F.col("last") + 1))
    prefixes = seeds.select(F.col("rank").alias("a")).unionByName(seeds.sparkSession.createDataFrame([(0,)], "a int"))
    if at is not None:
        prefixes = seeds.sparkSession.createDataFrame([(a,) for a in at], "a int")
    cover = dated.select(*KEY, "w", "first", "last").distinct().join(F.broadcast(prefixes), F.col("first") <= F.col("a")).groupBy("lens_id", "a").agg(F.sum("w").alias("cov"))
    marginal = dated.join(F.broadcast(prefixes), F.col("first") > F.col("a")).groupBy("lens_id", "a", "node_id").agg(F.sum("w").alias("m"))
    top = marginal.withColumn("r", F.row_number().over(Window.partitionBy("lens_id", "a").orderBy(F.desc("m"), "node_id"))).where(F.col("r") <= k).groupBy("lens_id", "a").agg(F.sum("m").alias("top"))
    grid = comms.select("lens_id").distinct().crossJoin(F.broadcast(prefixes))
    return grid.join(cover, ["lens_id", "a"], "left").join(top, ["lens_id", "a"], "left").groupBy("lens_id").agg(F.min(F.coalesce("cov", F.lit(0)) + F.coalesce("top", F.lit(0))).alias("lam_up"))


def random_seeds(nodes: DataFrame, k: int, seed: int = 42) -> DataFrame:
    return with_coin(nodes.select("node_id"), "_u", base(seed, 31), ["node_id"]).orderBy("_u", "node_id").limit(k).select("node_id")


def degree_seeds(edges: DataFrame, k: int) -> DataFrame:
    return edges.groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("d")).orderBy(F.desc("d"), "node_id").limit(k).select("node_id", "d")


def no_spread_set(members: DataFrame, comms: DataFrame, refs: DataFrame, k: int, c: float) -> list[int]:
    """The greedy size-k set when nothing propagates; a node is worth its own memberships."""
    rows = members.join(comms, ["lens_id", "comm_id"]).join(refs, "lens_id").groupBy("node_id").agg(F.sum(F.col("alpha_ppm") / 1e6 / F.col("ref")).alias("v"))
    return [r["node_id"] for r in rows.orderBy(F.desc("v"), "node_id").limit(k).collect()]
