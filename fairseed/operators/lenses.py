"""Lenses: groupings of the nodes into communities with fairness weights.

``members(lens_id, comm_id, node_id, slot)`` is a bridge table, so a node may be in several communities of a
lens; ``comms(lens_id, comm_id, n, alpha_ppm)`` has sizes and weights in millionths.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairseed.functions.coin import absorb_np, base, with_coin
from fairseed.operators.graphs import ONE_TASK, _in_one_task, connected, smallest_reachable, symmetrize
from fairseed.sources.tables import cut, load


@dataclass
class Lenses:
    members: DataFrame
    comms: DataFrame


def attribute(nodes: DataFrame, *cols: str | Column) -> DataFrame:
    """(node_id, comm_id): one community for each combination of values, numbered in their order from 0."""
    named = nodes.select("node_id", *[(F.col(c) if isinstance(c, str) else c).alias(f"_v{i}") for i, c in enumerate(cols)])
    keys = [f"_v{i}" for i in range(len(cols))]
    known = named.dropna(subset=keys)
    # The window without a partition runs over distinct values only.
    ids = known.select(*keys).distinct().withColumn("comm_id", (F.row_number().over(Window.orderBy(*keys)) - 1).cast("bigint"))
    return known.join(ids, keys).select("node_id", "comm_id").distinct()


def drop_small(groups: DataFrame, least: int = 10) -> DataFrame:
    """Without communities of fewer than ``least`` nodes."""
    n = F.count("*").over(Window.partitionBy("comm_id"))
    return groups.withColumn("_n", n).where(F.col("_n") >= least).drop("_n")


def vote(edges: DataFrame, nodes: DataFrame, groups: DataFrame, max_rounds: int | None = None, rest: int = -1, near: DataFrame | None = None) -> DataFrame:
    """One community for each node. Of several own labels the one most frequent among the neighbours wins; a node
    without a label takes its neighbours' most frequent one, again and again until nothing changes; ties go to
    the smallest label; nodes that no label reaches form a community of their own, ``rest``. ``max_rounds`` says how far
    labels travel; by default as far as they can. ``near`` has both directions of the edges where they are at hand.

    Votes are counted where they decide only: for nodes with several own labels, and for those that have none yet."""
    near = cut(symmetrize(edges)) if near is None else near
    w = Window.partitionBy("node_id").orderBy(F.desc("votes"), "comm_id")

    def tally(labels: DataFrame, whose: DataFrame) -> DataFrame:
        return near.join(whose.select(F.col("node_id").alias("src")), "src", "left_semi").join(labels, near.dst == labels.node_id).groupBy(F.col("src").alias("node_id"), "comm_id").agg(F.count("*").alias("votes"))

    groups = cut(groups.select("node_id", "comm_id"))
    several = groups.groupBy("node_id").agg(F.count("*").alias("n")).where("n > 1")
    label = groups
    if not several.isEmpty():
        own = groups.join(tally(groups, several), ["node_id", "comm_id"], "left").withColumn("votes", F.coalesce("votes", F.lit(0)))
        label = cut(own.withColumn("r", F.row_number().over(w)).where("r = 1").select("node_id", "comm_id"))
    ends = cut(near.select(F.col("src").alias("node_id")).distinct())
    for _ in range(max_rounds) if max_rounds else itertools.count():
        bare = ends.join(label, "node_id", "left_anti")
        if bare.isEmpty():
            break
        new = cut(tally(label, bare).withColumn("r", F.row_number().over(w)).where("r = 1").select("node_id", "comm_id"))
        if new.isEmpty():
            break
        label = label.unionByName(new)
    left = nodes.select("node_id").join(label, "node_id", "left_anti").withColumn("comm_id", F.lit(rest).cast("bigint"))
    return label.unionByName(left)


def members(groups: DataFrame, lens_id: int) -> DataFrame:
    slot = (F.row_number().over(Window.partitionBy("comm_id").orderBy("node_id")) - 1).cast("bigint")
    return groups.select(F.lit(lens_id).cast("int").alias("lens_id"), F.col("comm_id").cast("bigint").alias("comm_id"), F.col("node_id").cast("bigint").alias("node_id"), slot.alias("slot"))


#: The largest weight + 1 in millionths by size class (below n/5, below n/2, from n/2 on).
SPANS = (1_000_000, 100_000, 10_000)


def weights(sizes: DataFrame, nodes: int, seed: int = 42) -> DataFrame:
    """(lens_id, comm_id, n) to comms: weights uniform up to 1, 0.1 or 0.01 by size class."""
    span = F.when(F.col("n") * 2 >= nodes, SPANS[2]).when(F.col("n") * 5 >= nodes, SPANS[1]).otherwise(SPANS[0])
    tossed = with_coin(sizes, "_u", base(seed, 1), ["lens_id", F.col("comm_id") + 1])
    return tossed.select("lens_id", "comm_id", "n", (1 + F.col("_u") % (span - 1)).cast("int").alias("alpha_ppm"))


def build(groups: dict[int, DataFrame], nodes: int, seed: int = 42) -> Lenses:
    """Lenses from groupings by lens id."""
    m = reduce(DataFrame.unionByName, [members(g, k) for k, g in groups.items()])
    sizes = m.groupBy("lens_id", "comm_id").agg(F.count("*").alias("n"))
    return Lenses(m, weights(sizes, nodes, seed))


def inverse(lenses: Lenses, lens_id: int, new_id: int, seed: int = 42) -> Lenses:
    """The same communities; a weight becomes its complement with probability 3/4."""
    comms = with_coin(lenses.comms.where(F.col("lens_id") == lens_id), "_u", base(seed, 2), ["lens_id", F.col("comm_id") + 1])
    alpha = F.when(F.col("_u") % 4 < 3, 1_000_000 - F.col("alpha_ppm")).otherwise(F.col("alpha_ppm")).cast("int")
    out = comms.select(F.lit(new_id).cast("int").alias("lens_id"), "comm_id", "n", alpha.alias("alpha_ppm"))
    return Lenses(lenses.members.where(F.col("lens_id") == lens_id).withColumn("lens_id", F.lit(new_id).cast("int")), out)


def union(*parts: Lenses) -> Lenses:
    return Lenses(reduce(DataFrame.unionByName, [p.members for p in parts]), reduce(DataFrame.unionByName, [p.comms for p in parts]))


def random(nodes: DataFrame, parts: int, seed: int = 42) -> DataFrame:
    """A lens without meaning: a coin for each node."""
    return with_coin(nodes.select("node_id"), "_u", base(seed, 3), ["node_id"]).select("node_id", (F.col("_u") % parts).cast("bigint").alias("comm_id"))


def propagation_kernel(ids: np.ndarray, a: np.ndarray, b: np.ndarray, comm: np.ndarray, max_rounds: int) -> np.ndarray:
    """Labels of the nodes ``ids`` that start as ``comm``: the same turns, ties and stops as the joins of ``label_propagation``,
    on arrays. Edges are given in both directions by positions."""
    names, label = np.unique(comm, return_inverse=True)
    turn = absorb_np(np.full(len(ids), base(5), np.int64), ids) % 2
    sides = [turn[a] == t for t in (0, 1)]
    sides = [(a[s], b[s]) for s in sides]
    quiet = 0
    for r in range(2 * max_rounds):
        x, y = sides[r % 2]
        v, c, votes = _kin(x, label[y], None, max(len(names), len(ids)))
        first = _first_best(v, 2 * votes + (c == label[v]))
        moved = first[c[first] != label[v[first]]]
        label[v[moved]] = c[moved]
        quiet = 0 if len(moved) else quiet + 1
        if quiet == 2:
            break
    return names[label]


def label_propagation(edges: DataFrame, nodes: DataFrame, init: DataFrame | None = None, max_rounds: int = 30, one_task: int = ONE_TASK, near: DataFrame | None = None) -> DataFrame:
    """(node_id, comm_id): a node keeps its label if that is a most frequent one among its neighbours, else it takes
    the smallest such. Nodes of even and odd rank take turns, so that two sides don't swap labels for ever.

    Graphs of up to ``one_task`` edges with one label for each node are done by one task, others by joins, with the same
    result."""
    near = cut(symmetrize(edges)) if near is None else near
    label = nodes.select("node_id", F.col("node_id").alias("comm_id")) if init is None else init
    if near.count() <= one_task and label.groupBy("node_id").agg(F.count("*").alias("n"), F.count("comm_id").alias("k")).where("n > 1 or k < n").isEmpty():

        def kernel(ids: np.ndarray, a: np.ndarray, b: np.ndarray, comm: np.ndarray) -> pd.DataFrame:
            return pd.DataFrame({"node_id": ids, "comm_id": propagation_kernel(ids, a, b, comm, max_rounds)})

        return _in_one_task(near, label, kernel, "node_id long, comm_id long", "comm_id")
    label = cut(with_coin(label, "_h", base(5), ["node_id"]).select("node_id", "comm_id", (F.col("_h") % 2).alias("turn")))
    quiet = 0
    for r in range(2 * max_rounds):
        votes = near.join(label, near.dst == label.node_id).groupBy(F.col("src").alias("node_id"), "comm_id").agg(F.count("*").alias("v"))
        mine = label.where(F.col("turn") == r % 2).select("node_id", F.col("comm_id").alias("own"))
        best = votes.join(mine, "node_id").groupBy("node_id").agg(F.min_by("comm_id", F.struct(-F.col("v"), F.when(F.col("comm_id") == F.col("own"), 0).otherwise(1), "comm_id")).alias("new"))
        new = cut(label.join(best, "node_id", "left").select("node_id", F.coalesce("new", "comm_id").alias("comm_id"), "turn", (F.coalesce("new", "comm_id") != F.col("comm_id")).alias("moved")))
        moved = new.where("moved").limit(1).count()
        label = new.drop("moved")
        quiet = 0 if moved else quiet + 1
        if quiet == 2:
            break
    return label.select("node_id", "comm_id")


def modularity(edges: DataFrame, groups: DataFrame) -> DataFrame:
    """One row (modularity) of an undirected graph with a community for each node."""
    near = symmetrize(edges)
    a, b = groups.select(F.col("node_id").alias("src"), F.col("comm_id").alias("ca")), groups.select(F.col("node_id").alias("dst"), F.col("comm_id").alias("cb"))
    own = near.join(a, "src").join(b, "dst")
    by = own.groupBy("ca").agg(F.count("*").alias("deg"), F.sum((F.col("ca") == F.col("cb")).cast("long")).alias("inside"))
    total = by.agg(F.sum("deg").alias("m2"))
    return by.join(F.broadcast(total)).agg(F.sum(F.col("inside") / F.col("m2") - F.pow(F.col("deg") / F.col("m2"), F.lit(2.0))).alias("modularity"))


def _kin(x: np.ndarray, label: np.ndarray, w: np.ndarray | None, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(x, label, total weight) of the distinct pairs in their order; without ``w`` every row weighs 1. Both are below ``n``."""
    key = x * n + label
    if w is not None:
        order = np.argsort(key)
        key, w = key[order], w[order]
    else:
        key.sort()
    first = np.flatnonzero(np.diff(key, prepend=-1))
    total = np.diff(first, append=len(key)).astype(float) if w is None else np.add.reduceat(w, first) if len(first) else w
    return *np.divmod(key[first], n), total


def _first_best(v: np.ndarray, score: np.ndarray) -> np.ndarray:
    """For each run of equal ``v`` the first place of its largest score."""
    start = np.flatnonzero(np.diff(v, prepend=-1))
    if not len(start):
        return start
    top = np.flatnonzero(score == np.repeat(np.maximum.reduceat(score, start), np.diff(start, append=len(v))))
    return top[np.flatnonzero(np.diff(v[top], prepend=-1))]


def leiden_kernel(ids: np.ndarray, a: np.ndarray, b: np.ndarray, resolution: float, levels: int, rounds: int, seed: int) -> np.ndarray:
    """Communities of the nodes ``ids`` of an undirected graph, given with both directions of every edge by positions:
    the same moves, ties and stops as the joins of ``leiden``, on arrays. Units are named by their smallest node."""
    names, home, weight = ids, np.arange(len(ids)), np.ones(len(a))
    total = float(len(a)) or 1.0
    for level in range(levels):
        n = len(names)
        deg = np.bincount(a, weight, n)
        # a unit without neighbours has no degree and takes no part
        known = np.bincount(a, minlength=n) > 0
        label, still = np.arange(n), 0
        other = a != b
        x, y, w = a[other], b[other], weight[other]
        for r in range(rounds):
            tot = np.bincount(label, deg, n)
            turn = (absorb_np(np.full(n, base(seed, level, r), np.int64), names) % 2 == 0) & known
            now = turn[x]
            v, c2, kin = _kin(x[now], label[y[now]], None if level == 0 else w[now], n)
            own = c2 == label[v]
            gain = np.round(kin - resolution * deg[v] * np.where(own, tot[c2] - deg[v], tot[c2]) / total, 9)
            stay = np.round(-resolution * deg * (tot[label] - deg) / total, 9)
            stay[v[own]] = gain[own]
            cand = np.flatnonzero(~own)
            first = cand[_first_best(v[cand], gain[cand])]
            move = first[gain[first] > stay[v[first]]]
            label[v[move]] = c2[move]
            still = 0 if len(move) else still + 1
            if still == 3:
                break
        # Parts that hang together only through other communities become units of their own.
        inner = label[a] == label[b]
        part = smallest_reachable(n, a[inner], b[inner])
        low, unit = np.unique(part, return_inverse=True)
        home = unit[home]
        a, b, weight = _kin(unit[a], unit[b], None if level == 0 else weight, len(low))
        names = names[low]
        if len(low) == n:
            break
    return names[home]


def leiden(edges: DataFrame, nodes: DataFrame, resolution: float = 1.0, levels: int = 4, rounds: int = 12, seed: int = 11, one_task: int = ONE_TASK, near: DataFrame | None = None) -> DataFrame:
    """(node_id, comm_id) by moves that raise modularity, refinement into connected parts, contraction, and again.

    In a round half of the nodes, chosen by coin, move at once to the neighbouring community of best gain. Parts of
    a community that hang together only through others are split before it is contracted. Communities are
    named by their smallest node. Graphs of up to ``one_task`` edges are done by one task, larger ones by joins, with the
    same result."""
    base_edges = (cut(symmetrize(edges)) if near is None else near).withColumn("w", F.lit(1.0))
    if base_edges.count() <= one_task:

        def kernel(ids: np.ndarray, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
            return pd.DataFrame({"node_id": ids, "comm_id": leiden_kernel(ids, a, b, resolution, levels, rounds, seed)})

        return _in_one_task(base_edges, nodes, kernel, "node_id long, comm_id long")
    home = nodes.select("node_id", F.col("node_id").alias("top"))
    e = base_edges
    units = nodes.select("node_id")
    total = float(base_edges.count()) or 1.0
    for level in range(levels):
        deg = cut(e.groupBy(F.col("src").alias("node_id")).agg(F.sum("w").alias("k")))
        label = cut(units.select("node_id", F.col("node_id").alias("c")))
        still = 0
        for r in range(rounds):
            tot = deg.join(label, "node_id").groupBy("c").agg(F.sum("k").alias("tot"))
            to = e.where("src <> dst").join(label, e.dst == label.node_id).groupBy(F.col("src").alias("node_id"), F.col("c").alias("c2")).agg(F.sum("w").alias("kin"))
            turn = with_coin(label, "_h", base(seed, level, r), ["node_id"]).where("_h % 2 = 0").select("node_id", "c").join(deg, "node_id")
            cand = to.join(turn, "node_id").join(tot.select(F.col("c").alias("c2"), "tot"), "c2")
            own_tot = F.when(F.col("c2") == F.col("c"), F.col("tot") - F.col("k")).otherwise(F.col("tot"))
            gain = F.round(F.col("kin") - resolution * F.col("k") * own_tot / total, 9)
            stay = turn.join(tot, "c").join(to.withColumnRenamed("c2", "c"), ["node_id", "c"], "left").select("node_id", F.round(F.coalesce("kin", F.lit(0.0)) - resolution * F.col("k") * (F.col("tot") - F.col("k")) / total, 9).alias("stay"))
            best = cand.withColumn("g", gain).where("c2 <> c").groupBy("node_id").agg(F.min_by(F.struct(F.col("c2"), F.col("g")), F.struct(-F.col("g"), F.col("c2"))).alias("b"))
            move = best.join(stay, "node_id").where("b.g > stay").select("node_id", F.col("b.c2").alias("new"))
            new = cut(label.join(move, "node_id", "left").select("node_id", F.coalesce("new", "c").alias("c"), F.col("new").isNotNull().alias("moved")))
            moved = new.where("moved").limit(1).count()
            label = new.drop("moved")
            still = 0 if moved else still + 1
            if still == 3:
                break
        # Refinement: components of each community become the units of the next level.
        inner = e.join(label.withColumnRenamed("c", "ca"), e.src == F.col("node_id")).drop("node_id").join(label.withColumnRenamed("c", "cb"), e.dst == F.col("node_id")).where("ca = cb").select("src", "dst")
        part = connected(inner, units, one_task=one_task)
        home = cut(home.join(part.withColumnRenamed("node_id", "top"), "top").select("node_id", F.col("component").alias("top")))
        a, b = part.select(F.col("node_id").alias("src"), F.col("component").alias("s2")), part.select(F.col("node_id").alias("dst"), F.col("component").alias("d2"))
        e = cut(e.join(a, "src").join(b, "dst").groupBy(F.col("s2").alias("src"), F.col("d2").alias("dst")).agg(F.sum("w").alias("w")))
        before, units = units, cut(part.select(F.col("component").alias("node_id")).distinct())
        if units.count() == before.count():
            break
    return home.select("node_id", F.col("top").alias("comm_id"))


def spectral(edges: DataFrame, nodes: DataFrame, parts: int, iters: int = 60, seed: int = 5) -> DataFrame:
    """(node_id, comm_id): leading vectors of the normalised adjacency by block power iteration, then k-means.

    Each product with the matrix is a join and a sum; only small Gram matrices come to the driver."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    near = symmetrize(edges)
    deg = near.groupBy("src").agg(F.count("*").alias("d"))
    m = cut(near.join(deg, "src").join(deg.select(F.col("src").alias("dst"), F.col("d").alias("e")), "dst").select("src", "dst", (1 / F.sqrt(F.col("d") * F.col("e"))).alias("w")))
    k = parts
    x = nodes.select("node_id")
    for j in range(k):
        x = with_coin(x, f"x{j}", base(seed, j), ["node_id"]).withColumn(f"x{j}", F.col(f"x{j}") / float(1 << 32) - 0.5)
    cols = [f"x{j}" for j in range(k)]
    x = cut(x)
    for r in range(iters):
        # Half identity, half adjacency: all eigenvalues are in [0, 1], so the leading ones win.
        y = m.join(x, m.dst == x.node_id).groupBy(F.col("src").alias("node_id")).agg(*[F.sum(F.col("w") * F.col(c)).alias(c + "n") for c in cols])
        x = x.join(y, "node_id", "left").select("node_id", *[(0.5 * F.col(c) + 0.5 * F.coalesce(c + "n", F.lit(0.0))).alias(c) for c in cols])
        if r % 6 == 5 or r == iters - 1:
            x = cut(x)
            gram = x.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"{a}_{b}") for a in cols for b in cols]).first()
            g = np.array([[gram[f"{a}_{b}"] for b in cols] for a in cols])
            back = np.linalg.inv(np.linalg.cholesky(g + 1e-12 * np.eye(k)).T)
            x = x.select("node_id", *[sum((F.col(a) * float(back[i, j]) for i, a in enumerate(cols)), F.lit(0.0)).alias(b) for j, b in enumerate(cols)])
    norm = F.sqrt(sum((F.col(c) * F.col(c) for c in cols), F.lit(1e-12)))
    rows = cut(x.select("node_id", F.array(*[F.col(c) / norm for c in cols]).alias("v"))).withColumn("features", array_to_vector("v"))
    fit = KMeans(k=parts, seed=seed, maxIter=40).fit(rows)
    return fit.transform(rows).select("node_id", F.col("prediction").cast("bigint").alias("comm_id"))


def family(truth: DataFrame | None, edges: DataFrame, nodes: DataFrame, count: int, n: int, seed: int = 42, parts: int = 4, near: DataFrame | None = None) -> Lenses:
    """Two to six lenses. With a true grouping: it, its inverse, then detected ones and their inverses;
    without one: detected groupings first (modularity, label propagation, spectral), then their inverses."""
    near = cut(symmetrize(edges)) if near is None else near
    found = leiden(edges, nodes, near=near)
    spread = label_propagation(edges, nodes, truth, near=near)
    if truth is not None:
        plain = {0: truth, 1: found, 2: spread}
        plan = {2: (0, "0i"), 3: (0, 1, 2), 4: (0, 1, 2, "0i"), 5: (0, 1, 2, "0i", "1i"), 6: (0, 1, 2, "0i", "1i", "2i")}[count]
    else:
        plain = {0: found, 1: spread}
        plan = (0, "0i") if count == 2 else (0, 1, 2, "0i", "1i", "2i")[:count]
        if 2 in plan or "2i" in plan:
            plain[2] = spectral(edges, nodes, parts)
    # Members and sizes both read the groupings, so these are made once.
    used = {k: cut(g) for k, g in plain.items() if k in plan or f"{k}i" in plan}
    all_ = build(used, n, seed)
    keep = [k for k in plan if isinstance(k, int)]
    pick = Lenses(all_.members.where(F.col("lens_id").isin(keep)), all_.comms.where(F.col("lens_id").isin(keep)))
    return union(pick, *[inverse(all_, int(k[0]), int(k[0]) + 3, seed) for k in plan if isinstance(k, str)])


def default_set(truth: DataFrame | None, edges: DataFrame, nodes: DataFrame, n: int, seed: int = 42, with_spectral: bool = False, parts: int = 4) -> Lenses:
    """The lenses of the main runs. With a true grouping: it, one by modularity, and label propagation that starts from it,
    with ``with_spectral`` a spectral one too. Without: modularity, label propagation from single nodes and from the
    communities of the first, and a spectral one."""
    found = leiden(edges, nodes)
    if truth is not None:
        groups = {0: truth, 1: found, 2: label_propagation(edges, nodes, vote(edges, nodes, truth))}
    else:
        groups = {0: found, 1: label_propagation(edges, nodes), 2: label_propagation(edges, nodes, found)}
    if truth is None or with_spectral:
        groups[3] = spectral(edges, nodes, parts)
    return build(groups, n, seed)


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (rand, nmi) of two groupings of the same nodes."""
    t = a.select("node_id", F.col("comm_id").alias("x")).join(b.select("node_id", F.col("comm_id").alias("y")), "node_id").groupBy("x", "y").agg(F.count("*").alias("c"))
    t = cut(t)
    px, py = t.groupBy("x").agg(F.sum("c").alias("cx")), t.groupBy("y").agg(F.sum("c").alias("cy"))
    n = t.agg(F.sum("c").alias("n"))
    joint = t.join(px, "x").join(py, "y").join(F.broadcast(n)).agg(F.sum(F.col("c") / F.col("n") * F.ln(F.col("c") * F.col("n") / (F.col("cx") * F.col("cy")))).alias("mi"), F.sum(F.col("c") * (F.col("c") - 1) / 2).alias("both"), F.first("n").alias("n"))
    hx = px.join(F.broadcast(n)).agg(F.sum(-F.col("cx") / F.col("n") * F.ln(F.col("cx") / F.col("n"))).alias("hx"), F.sum(F.col("cx") * (F.col("cx") - 1) / 2).alias("sx"))
    hy = py.join(F.broadcast(n)).agg(F.sum(-F.col("cy") / F.col("n") * F.ln(F.col("cy") / F.col("n"))).alias("hy"), F.sum(F.col("cy") * (F.col("cy") - 1) / 2).alias("sy"))
    pairs = F.col("n") * (F.col("n") - 1) / 2
    return joint.join(hx).join(hy).select(((pairs + 2 * F.col("both") - F.col("sx") - F.col("sy")) / pairs).alias("rand"), F.when((F.col("hx") + F.col("hy")) == 0, 1.0).otherwise(2 * F.col("mi") / (F.col("hx") + F.col("hy"))).alias("nmi"))


# ---- attribute lenses of the named graphs -------------------------------------------------------------
def attributes(spark: SparkSession, d: str, name: str) -> dict[int, DataFrame]:
    """Groupings by the attributes of the given tables."""
    if name == "parts":
        p = load(spark, d, "part").select(F.col("p_partkey").alias("node_id"), "p_brand", "p_type", F.floor((F.col("p_size") - 1) / 10).cast("int").alias("band"))
        return {k: attribute(p, c) for k, c in enumerate(("p_brand", "p_type", "band"))}
    if name == "customers":
        c = load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("node_id"), "c_nationkey", "n_regionkey", "c_mktsegment")
        return {k: attribute(c, x) for k, x in enumerate(("c_nationkey", "n_regionkey", "c_mktsegment"))}
    if name == "docs":
        t = load(spark, d, "documents").select(F.col("doc_id").alias("node_id"), "lang", "source")
        return {0: attribute(t, "lang"), 1: attribute(t, "source")}
    if name == "pages":
        t = load(spark, d, "pages").select(F.col("page_id").alias("node_id"), F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.regexp_extract("url", "://[^/]*/([a-z]*)", 1).alias("lang"))
        return {0: attribute(t, "lang"), 1: attribute(t, "host")}
    if name == "vecs":
        return {0: attribute(load(spark, d, "embeddings").select(F.col("vec_id").alias("node_id"), "label"), "label")}
    if name == "chat":
        t = load(spark, d, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).cast("bigint").alias("node_id"), "role", "conv_id")
        size = F.count("*").over(Window.partitionBy("conv_id"))
        return {0: attribute(t, "role"), 1: attribute(t.withColumn("size", size), "size")}
    if name == "users":
        e = load(spark, d, "events").groupBy(F.col("user_id").alias("node_id"), "event_type").agg(F.count("*").alias("c"))
        top = e.groupBy("node_id").agg(F.min_by("event_type", F.struct(-F.col("c"), F.col("event_type"))).alias("kind"), F.sum("c").alias("n"))
        return {0: attribute(top, "kind"), 1: attribute(top.withColumn("band", F.floor(F.log2("n")).cast("int")), "band")}
    if name == "trade":
        c = load(spark, d, "customer")
        shift = c.agg((F.max("c_custkey") + 1).alias("shift"))
        s = load(spark, d, "supplier").join(F.broadcast(shift)).select((F.col("s_suppkey") + F.col("shift")).alias("node_id"), F.col("s_nationkey").alias("nation"), F.lit(1).alias("kind"))
        t = c.select(F.col("c_custkey").alias("node_id"), F.col("c_nationkey").alias("nation"), F.lit(0).alias("kind")).unionByName(s)
        t = t.join(F.broadcast(load(spark, d, "nation")), F.col("nation") == F.col("n_nationkey"))
        return {0: attribute(t, "nation"), 1: attribute(t, "n_regionkey"), 2: attribute(t, "kind")}
    raise KeyError(name)
