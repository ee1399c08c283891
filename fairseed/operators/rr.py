"""Reverse sampling: for each sample and lens one realization, for each community one root and its reverse-
reachable set. A search that meets an anchor is dropped and counts as covered.

Two forms give the same rows: joins for graphs of any size, arrays for graphs that fit an executor.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.functions.coin import FULL, absorb_np, base, is_live, with_coin
from fairseed.operators.csr import Csr, chunks
from fairseed.operators.csr import TooLarge as TooLarge
from fairseed.operators.graphs import Graph
from fairseed.operators.lenses import Lenses
from fairseed.sources.tables import cut

ROOT, EDGE = 21, 22


def roots(spark: SparkSession, lenses: Lenses, lo: int, hi: int, seed: int, stream: int) -> DataFrame:
    """(i, lens_id, comm_id, node_id): a uniformly drawn member of every community for each sample."""
    rows = spark.range(lo, hi).select(F.col("id").alias("i")).crossJoin(lenses.comms.select("lens_id", "comm_id", "n"))
    drawn = with_coin(rows, "_r", base(seed, stream, ROOT), ["i", "lens_id", F.col("comm_id") + 1]).withColumn("slot", F.col("_r") % F.col("n"))
    return drawn.join(lenses.members, ["lens_id", "comm_id", "slot"]).select("i", "lens_id", "comm_id", "node_id")


def edge_states(df: DataFrame, seed: int, stream: int, share: str = "lens") -> DataFrame:
    """Add ``g_key``, the state of a realization: one for each sample and lens, or one for all lenses of a sample."""
    return with_coin(df, "g_key", base(seed, stream, EDGE), (["lens_id"] if share == "lens" else []) + ["i"])


def sample_join(spark: SparkSession, graph: Graph, lenses: Lenses, lo: int, hi: int, seed: int = 42, stream: int = 0, anchors: DataFrame | None = None, share: str = "lens", model: str = "ic", max_depth: int = 100_000) -> DataFrame:
    """(i, lens_id, comm_id, node_id, hit_anchor) by a frontier join for each level. Dropped searches have one row without a node.

    A search ends when its frontier is empty; running out of ``max_depth`` levels before that is an error."""
    key = ["i", "lens_id", "comm_id"]
    front = cut(edge_states(roots(spark, lenses, lo, hi, seed, stream), seed, stream, share))
    seen, done = front, None
    for _ in range(max_depth):
        if anchors is not None:
            hit = cut(front.join(F.broadcast(anchors.select("node_id").distinct()), "node_id", "left_semi").select(*key).distinct())
            done = hit if done is None else done.unionByName(hit)
            front = front.join(hit, key, "left_anti")
        e = front.join(graph.edges.select("src", "dst", "p_num", "p_den", "pos"), front.node_id == F.col("dst"))
        if model == "lt":
            live = with_coin(e, "_c", F.col("g_key"), ["dst"]).where(F.floor(F.col("_c") * F.col("p_den") / F.lit(1 << 32)) == F.col("pos"))
        else:
            live = with_coin(e, "_c", F.col("g_key"), ["src", "dst"]).where(is_live(F.col("_c"), F.col("p_num"), F.col("p_den")))
        new = live.select(*key, F.col("src").alias("node_id"), "g_key").distinct()
        front = cut(new.join(seen, [*key, "node_id"], "left_anti").select(*seen.columns))
        if front.isEmpty():
            break
        seen = seen.unionByName(front)
    else:
        raise RuntimeError(f"reverse searches go on after {max_depth} levels")
    out = seen.select(*key, "node_id", F.lit(False).alias("hit_anchor"))
    if done is None:
        return out
    flags = done.distinct().select(*key, F.lit(None).cast("bigint").alias("node_id"), F.lit(True).alias("hit_anchor"))
    return out.join(done.distinct(), key, "left_anti").unionByName(flags)


@dataclass
class Arrays:
    """A graph and its lenses as arrays, for the kernels of the array form."""

    csr: Csr
    lens: np.ndarray  # of each community
    comm: np.ndarray
    size: np.ndarray
    ppm: np.ndarray
    at: np.ndarray  # where the members of a community start
    member: np.ndarray  # positions, in slot order
    lens_ids: list[int] = field(default_factory=list)

    @classmethod
    def of(cls, graph: Graph, lenses: Lenses, most: int = 20_000_000) -> Arrays:
        csr = Csr.of(graph.nodes, graph.edges, most)
        c = cls.frame(lenses)
        rows = lenses.members.select("lens_id", "comm_id", "slot", "node_id")
        c.csr = csr
        c.member = c.placed(chunks(rows, rows.count()))
        return c

    def placed(self, parts: Iterator[list[np.ndarray]]) -> np.ndarray:
        """Members as positions in slot order, from rows (lens, community, slot, node) of which only a part is held at a time."""
        member, count = np.full(int(self.at[-1]), -1, np.int64), 0
        ids = np.array(self.lens_ids)
        first = np.searchsorted(self.lens, ids)
        for lens, comm, slot, node in parts:
            k = np.zeros(len(lens), np.int64)
            for q, lo in zip(ids, first, strict=True):
                own = lens == q
                k[own] = lo + np.searchsorted(self.comm[self.lens == q], comm[own])
            member[self.at[k] + slot] = self.csr.position(node)
            count += len(lens)
        if count != len(member) or (len(member) and member.min() < 0):
            raise ValueError(f"{len(member)} members were expected but {count} came, or slots repeat")
        return member

    @classmethod
    def frame(cls, lenses: Lenses, most: int = 2_000_000) -> Arrays:
        """The communities alone, for graphs that stay tables; refuses more than ``most`` of them."""
        if (n := lenses.comms.count()) > most:
            raise TooLarge(f"{n} communities are too many to hold")
        c = lenses.comms.toPandas().sort_values(["lens_id", "comm_id"])
        size = c.n.to_numpy(np.int64)
        return cls(None, c.lens_id.to_numpy(np.int64), c.comm_id.to_numpy(np.int64), size, c.alpha_ppm.to_numpy(np.int64), np.concatenate([[0], np.cumsum(size)]), np.zeros(0, np.int64), sorted(set(c.lens_id.tolist())))

    def width(self) -> dict[int, float]:
        """The largest linear value of each lens."""
        return {q: float((self.size * self.ppm)[self.lens == q].sum()) / 1e6 for q in self.lens_ids}

    def restricted(self, lens: int) -> Arrays:
        k = self.lens == lens
        idx = np.flatnonzero(k)
        member = np.concatenate([self.member[self.at[j] : self.at[j + 1]] for j in idx]) if len(idx) and self.csr else self.member[:0]
        return Arrays(self.csr, self.lens[k], self.comm[k], self.size[k], self.ppm[k], np.concatenate([[0], np.cumsum(self.size[k])]), member, [lens])

    def alone(self) -> np.ndarray:
        """(node, lens) values of single seeds when nothing spreads: the weights of a node's communities."""
        comm = np.repeat(np.arange(len(self.size)), self.size)
        q = np.searchsorted(self.lens_ids, self.lens[comm])
        return np.bincount(self.member * len(self.lens_ids) + q, self.ppm[comm] / 1e6, self.csr.n * len(self.lens_ids)).reshape(self.csr.n, -1)

    def values(self, node: np.ndarray, runs: int) -> np.ndarray:
        """Lens values of reached node positions of ``runs`` realizations, linear form."""
        count = np.bincount(node, minlength=self.csr.n) / runs
        x = np.add.reduceat(count[self.member], self.at[:-1]) if len(self.member) else np.zeros(len(self.size))
        return np.bincount(np.searchsorted(self.lens_ids, self.lens), x * self.ppm / 1e6, len(self.lens_ids))

    def sample_weighted(self, i: np.ndarray, seed: int, stream: int):
        """One search for each sample and lens, from a community drawn in proportion to weight times size: the value of
        a lens is its largest value times the share of its sets that are hit. Returns (search, node position)."""
        lens = np.array(self.lens_ids)
        ii, q = np.repeat(i.astype(np.int64), len(lens)), np.tile(np.arange(len(lens)), len(i))
        keyed = [base(seed, stream, 23, part) for part in range(3)]
        draw = [absorb_np(absorb_np(np.full(len(ii), k, np.int64), ii), lens[q]) for k in keyed]
        comm = np.zeros(len(ii), np.int64)
        for k in range(len(lens)):
            own = np.flatnonzero(self.lens == lens[k])
            upto = np.cumsum(self.size[own] * self.ppm[own])
            mine = q == k
            # two coins, since the total may exceed one
            comm[mine] = own[np.searchsorted(upto, (draw[0][mine] * FULL + draw[2][mine]) % upto[-1], side="right")]
        root = self.member[self.at[comm] + draw[1] % self.size[comm]]
        g = absorb_np(absorb_np(np.full(len(ii), base(seed, stream, EDGE), np.int64), lens[q]), ii)
        s, v, _ = self.csr.backward(g, root)
        return s, v

    def sample(self, i: np.ndarray, seed: int, stream: int, stop: np.ndarray | None = None, share: str = "lens", model: str = "ic"):
        """(search, node position, ended searches); searches are numbered sample by sample, community by community."""
        j = len(self.size)
        ii, cc = np.repeat(i.astype(np.int64), j), np.tile(np.arange(j), len(i))
        r = np.full(len(ii), base(seed, stream, ROOT), np.int64)
        for k in (ii, self.lens[cc], self.comm[cc] + 1):
            r = absorb_np(r, k)
        root = self.member[self.at[cc] + r % self.size[cc]]
        g = np.full(len(ii), base(seed, stream, EDGE), np.int64)
        if share == "lens":
            g = absorb_np(g, self.lens[cc])
        return self.csr.backward(absorb_np(g, ii), root, stop, model)


def sample_array(spark: SparkSession, arrays: Arrays, lo: int, hi: int, seed: int = 42, stream: int = 0, anchors: list[int] | None = None, share: str = "lens", model: str = "ic", shared=None) -> DataFrame:
    """Compact sets (i, lens_id, comm_id, nodes, hit_anchor), sorted nodes, none if dropped; no shuffle."""
    held = shared or spark.sparkContext.broadcast(replace(arrays, csr=arrays.csr.half(False)))
    picked = [int(a) for a in anchors or ()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = held.value
        j = len(a.size)
        stop = None
        if picked:
            stop = np.zeros(a.csr.n, bool)
            stop[a.csr.position(np.array(picked, np.int64))] = True
        for b in batches:
            ids = b.column(0).to_numpy()
            for part in np.array_split(ids, max(1, len(ids) * j // 20_000)):
                s, v, ended = a.sample(part, seed, stream, stop, share, model)
                n = len(part) * j
                at = np.concatenate([[0], np.cumsum(np.bincount(s, minlength=n))]).astype(np.int32)
                hit = np.zeros(n, bool)
                hit[ended] = True
                nodes = pa.ListArray.from_arrays(pa.array(at), pa.array(a.csr.ids[v]))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(part, j)), pa.array(np.tile(a.lens, len(part)).astype(np.int32)), pa.array(np.tile(a.comm, len(part))), nodes, pa.array(hit)], names=["i", "lens_id", "comm_id", "nodes", "hit_anchor"])

    parts = max(1, min(spark.sparkContext.defaultParallelism, (hi - lo) * max(1, len(arrays.size)) // 2000))
    return spark.range(lo, hi, 1, parts).mapInArrow(run, "i long, lens_id int, comm_id long, nodes array<long>, hit_anchor boolean")


def estimate_weighted(spark: SparkSession, arrays: Arrays, seeds: list[int], lo: int, hi: int, seed: int = 42, stream: int = 0) -> DataFrame:
    """(lens_id, sigma) of a seed set from sets whose communities are drawn by weight; linear form."""
    shared, width = spark.sparkContext.broadcast(arrays), arrays.width()
    picked = [int(v) for v in seeds]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = shared.value
        on = np.zeros(a.csr.n, bool)
        on[a.csr.position(np.array(picked, np.int64))] = True
        for b in batches:
            s, v = a.sample_weighted(b.column(0).to_numpy(), seed, stream)
            hit = np.unique(s[on[v]])
            count = np.bincount(hit % len(a.lens_ids), minlength=len(a.lens_ids))
            yield pa.RecordBatch.from_arrays([pa.array(a.lens_ids, pa.int32()), pa.array(count)], names=["lens_id", "hits"])

    hits_ = spark.range(lo, hi).mapInArrow(run, "lens_id int, hits long").groupBy("lens_id").agg(F.sum("hits").alias("hits"))
    wide = spark.createDataFrame([(int(q), float(w)) for q, w in width.items()], "lens_id int, width double")
    return hits_.join(F.broadcast(wide), "lens_id").select("lens_id", (F.col("width") * F.col("hits") / F.lit(float(hi - lo))).alias("sigma"))


def long_form(compact: DataFrame) -> DataFrame:
    """Compact sets as (i, lens_id, comm_id, node_id, hit_anchor) rows."""
    return compact.select("i", "lens_id", "comm_id", F.explode_outer("nodes").alias("node_id"), "hit_anchor")


def plain_lens(nodes: DataFrame) -> Lenses:
    """One lens with one community of all nodes and weight 1: ordinary reverse-reachable sets."""
    from fairseed.operators.lenses import members

    m = members(nodes.select("node_id", F.lit(0).cast("bigint").alias("comm_id")), 0)
    return Lenses(m, m.groupBy("lens_id", "comm_id").agg(F.count("*").alias("n")).withColumn("alpha_ppm", F.lit(1_000_000)))


def hits(rows: DataFrame, seeds: DataFrame) -> DataFrame:
    """(lens_id, comm_id, hits) of a seed set over long-form sets; dropped sets count as hit."""
    met = rows.where("not hit_anchor").join(F.broadcast(seeds.select("node_id").distinct()), "node_id", "left_semi").select("i", "lens_id", "comm_id")
    return met.unionByName(rows.where("hit_anchor").select("i", "lens_id", "comm_id")).distinct().groupBy("lens_id", "comm_id").agg(F.count("*").alias("hits"))


def estimate_linear(hit: DataFrame, comms: DataFrame, theta: int) -> DataFrame:
    """(lens_id, comm_id, f): alpha * n * hits / theta, unbiased."""
    return comms.join(hit, ["lens_id", "comm_id"], "left").select("lens_id", "comm_id", (F.col("alpha_ppm") * F.col("n") * F.coalesce("hits", F.lit(0)) / F.lit(1e6 * theta)).alias("f"))


def series_weights(alpha: float, terms: int) -> list[float]:
    b, out = alpha, []
    for t in range(1, terms + 1):
        out.append(b)
        b *= (t - alpha) / (t + 1)
    return out


def estimate_welfare(hit: DataFrame, comms: DataFrame, theta: int, mode: str = "plugin", terms: int = 64) -> DataFrame:
    """(lens_id, comm_id, f) of the welfare form. 'plugin' puts the hit share into the power and is biased low;
    'series' sums unbiased estimates of the powers of the miss share, less the constant of the empty set."""
    c = comms.join(hit, ["lens_id", "comm_id"], "left").withColumn("h", F.coalesce("hits", F.lit(0)).cast("double")).withColumn("a", F.col("alpha_ppm") / F.lit(1e6))
    if mode == "plugin":
        return c.select("lens_id", "comm_id", F.when(F.col("h") == 0, 0.0).otherwise(F.col("n") * F.pow(F.col("h") / theta, F.col("a"))).alias("f"))
    last = min(terms, theta)

    def total(misses):
        start = F.struct(F.lit(0.0).alias("sum"), F.col("a").alias("b"), F.lit(1.0).alias("p"))

        def step(acc, t):
            # p: choose(misses, t) / choose(theta, t), factor by factor
            p = acc["p"] * F.greatest(misses - t + 1, F.lit(0.0)) / (F.lit(float(theta)) - t + 1)
            return F.struct((acc["sum"] + acc["b"] * p).alias("sum"), (acc["b"] * (t - F.col("a")) / (t + 1)).alias("b"), p.alias("p"))

        return F.aggregate(F.sequence(F.lit(1), F.lit(last)), start, step)["sum"]

    return c.select("lens_id", "comm_id", (F.col("n") * (total(F.lit(float(theta))) - total(F.lit(float(theta)) - F.col("h")))).alias("f"))


def estimate_surrogate(f: DataFrame, refs: DataFrame, c: float) -> DataFrame:
    """One row (h): sum over lenses of the estimated ratios cut off at c; biased low by the cut."""
    return f.groupBy("lens_id").agg(F.sum("f").alias("sigma")).join(refs, "lens_id").agg(F.sum(F.least(F.col("sigma") / F.col("ref"), F.lit(float(c)))).alias("h"))
