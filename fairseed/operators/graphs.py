"""Graphs from the given tables: nodes, directed pairs and edge probabilities.

Pairs are built by equi-joins on shared keys and are distinct without loops. Probabilities are rationals, so
every engine tosses the same coins. ``pos`` is the rank of a source among the in-neighbours of its target.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairseed.functions.coin import base, with_coin
from fairseed.sources.tables import cut, load


@dataclass
class Graph:
    nodes: DataFrame  # node_id
    edges: DataFrame  # src, dst, p_num, p_den, pos


def _pairs(links: DataFrame, key: list[str], node: str) -> DataFrame:
    """Distinct ordered pairs of nodes that share a key; loops are left out."""
    a, b = links.select(*key, F.col(node).alias("src")), links.select(*key, F.col(node).alias("dst"))
    return a.join(b, key).where("src <> dst").select("src", "dst").distinct()


def symmetrize(pairs: DataFrame) -> DataFrame:
    """Both directions of every pair, each once, without loops."""
    return pairs.select("src", "dst").unionByName(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src <> dst").distinct()


def weights(pairs: DataFrame, rule: str = "reciprocal", num: int = 1, den: int = 10, seed: int = 42) -> DataFrame:
    """Edges with probabilities: 1 / in-degree, one constant, or 1/10, 1/100, 1/1000 by coin ('trivalency').
    Rule 'column' keeps p_num and p_den of the input."""
    w = Window.partitionBy("dst")
    pos = (F.row_number().over(w.orderBy("src")) - 1).cast("int").alias("pos")
    if rule == "reciprocal":
        return pairs.select("src", "dst", F.lit(1).cast("bigint").alias("p_num"), F.count("*").over(w).alias("p_den"), pos)
    if rule == "constant":
        return pairs.select("src", "dst", F.lit(num).cast("bigint").alias("p_num"), F.lit(den).cast("bigint").alias("p_den"), pos)
    if rule == "trivalency":
        tossed = with_coin(pairs, "_c", base(seed, 7), ["src", "dst"])
        return tossed.select("src", "dst", F.lit(1).cast("bigint").alias("p_num"), F.pow(F.lit(10), F.col("_c") % 3 + 1).cast("bigint").alias("p_den"), pos)
    if rule == "column":
        return pairs.select("src", "dst", "p_num", "p_den", pos)
    raise ValueError(rule)


# ---- pairs and nodes of the named graphs -----------------------------------------------------------
def parts_pairs(spark: SparkSession, d: str) -> DataFrame:
    return _pairs(load(spark, d, "lineitem").select("l_orderkey", "l_partkey").distinct(), ["l_orderkey"], "l_partkey")


def customers_pairs(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders").select("o_orderkey", "o_custkey", F.date_format("o_orderdate", "yyyyMM").alias("month"))
    rows = load(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return _pairs(rows.select("l_partkey", "month", "o_custkey").distinct(), ["l_partkey", "month"], "o_custkey")


def trade_pairs(spark: SparkSession, d: str) -> DataFrame:
    shift = load(spark, d, "customer").agg((F.max("c_custkey") + 1).alias("shift"))
    o = load(spark, d, "orders").select("o_orderkey", "o_custkey")
    one = load(spark, d, "lineitem").select("l_orderkey", "l_suppkey").join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("l_suppkey", "o_custkey").distinct()
    one = one.join(F.broadcast(shift)).select((F.col("l_suppkey") + F.col("shift")).alias("src"), F.col("o_custkey").alias("dst"))
    return symmetrize(one)


HOURS = 6


def users_pairs(spark: SparkSession, d: str) -> DataFrame:
    """An event links its user to users with an event of the same type and property within the next hours. The
    interval join is an equi-join on slots of that length: a later event lies in the same slot or the next."""
    e = load(spark, d, "events").select("ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"))
    e = e.withColumn("slot", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (3600 * HOURS)))
    a = e.select("event_type", "k", F.col("ts").alias("t1"), F.col("user_id").alias("src"), F.explode(F.array("slot", F.col("slot") + 1)).alias("slot"))
    b = e.select("event_type", "k", F.col("ts").alias("t2"), F.col("user_id").alias("dst"), "slot")
    near = a.join(b, ["event_type", "k", "slot"]).where((F.col("t1") < F.col("t2")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {HOURS} HOURS")) & (F.col("src") != F.col("dst")))
    return near.select("src", "dst").distinct()


def _capped_pairs(links: DataFrame, key: str, node: str, cap: int) -> DataFrame:
    """All pairs by keys that up to ``cap`` nodes share. The nodes of a larger key are linked through the smallest of
    them, in both directions, so that components and votes stay whole without all pairs."""
    size = links.groupBy(key).agg(F.count("*").alias("_n"), F.min(node).alias("_hub")).where("_n > 1")
    small = _pairs(links.join(size.where(F.col("_n") <= cap).select(key), key, "left_semi"), [key], node)
    spokes = links.join(size.where(F.col("_n") > cap).select(key, "_hub"), key).select(F.col("_hub").alias("src"), F.col(node).alias("dst"))
    return small.unionByName(symmetrize(spokes)).distinct()


def doc_lines(spark: SparkSession, d: str) -> DataFrame:
    line = F.explode(F.split("text", "\n"))
    return load(spark, d, "documents").select("doc_id", line.alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= 20).distinct()


def docs_pairs(spark: SparkSession, d: str) -> DataFrame:
    return _capped_pairs(doc_lines(spark, d), "line", "doc_id", 50)


def pages_pairs(spark: SparkSession, d: str, cap: int | None = None) -> DataFrame:
    """Pages that share a link. Up to 1,000 pages a link may be shared by 30 for all pairs, on larger tables by 60."""
    cap = cap or (60 if load(spark, d, "pages").count() > 1000 else 30)
    href = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return _capped_pairs(load(spark, d, "pages").select("page_id", href.alias("href")).distinct(), "href", "page_id", cap)


def vecs_pairs(spark: SparkSession, d: str, top: int = 8, block: int = 2048) -> DataFrame:
    """The ``top`` nearest vectors by cosine point to each vector. Blocks meet block by block; a task holds two."""
    v = load(spark, d, "embeddings").select("vec_id", "embedding").withColumn("b", (F.xxhash64("vec_id") % 8 + 8) % 8 if block else F.lit(0))
    n = 8
    left = v.select("vec_id", "embedding", F.col("b").alias("i"), F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j"))
    right = v.select("vec_id", "embedding", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("i"), F.col("b").alias("j"))

    def meet(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"src": [], "dst": [], "score": []})
        x, y = np.stack(a.embedding).astype(float), np.stack(b.embedding).astype(float)
        s = (x / np.linalg.norm(x, axis=1, keepdims=True)) @ (y / np.linalg.norm(y, axis=1, keepdims=True)).T
        s[a.vec_id.to_numpy()[:, None] == b.vec_id.to_numpy()] = -np.inf
        k = min(top, s.shape[1])
        at = np.argpartition(-s, k - 1, axis=1)[:, :k]
        return pd.DataFrame({"src": b.vec_id.to_numpy()[at].ravel(), "dst": np.repeat(a.vec_id.to_numpy(), k), "score": np.take_along_axis(s, at, 1).ravel()})

    near = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(meet, "src long, dst long, score double").where("score > -2")
    w = Window.partitionBy("dst").orderBy(F.desc(F.round("score", 9)), "src")
    return near.withColumn("r", F.row_number().over(w)).where(F.col("r") <= top).select("src", "dst")


def chat_pairs(spark: SparkSession, d: str) -> DataFrame:
    t = load(spark, d, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).cast("bigint").alias("src"), "conv_id", "turn").distinct()
    later = F.lead("src").over(Window.partitionBy("conv_id").orderBy("turn"))
    return t.select("src", later.alias("dst")).where("dst is not null")


def tree_pairs(spark: SparkSession, d: str) -> DataFrame:
    n, c, s = load(spark, d, "nation"), load(spark, d, "customer"), load(spark, d, "supplier")
    shift = c.agg((F.max("c_custkey") + 1001).alias("shift"))
    regions = n.select(F.col("n_regionkey").cast("bigint").alias("src"), (F.col("n_nationkey") + 100).cast("bigint").alias("dst"))
    buyers = c.select((F.col("c_nationkey") + 100).cast("bigint").alias("src"), (F.col("c_custkey") + 1000).alias("dst"))
    sellers = s.join(F.broadcast(shift)).select((F.col("s_nationkey") + 100).cast("bigint").alias("src"), (F.col("s_suppkey") + F.col("shift")).alias("dst"))
    return regions.unionByName(buyers).unionByName(sellers)


def _nodes_of(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("src").alias("node_id")).unionByName(pairs.select(F.col("dst").alias("node_id"))).distinct()


PAIRS = {"parts": parts_pairs, "customers": customers_pairs, "trade": trade_pairs, "users": users_pairs, "docs": docs_pairs, "pages": pages_pairs, "vecs": vecs_pairs, "chat": chat_pairs, "tree": tree_pairs}
_KEYS = {"parts": ("part", "p_partkey"), "customers": ("customer", "c_custkey"), "users": ("events", "user_id"), "docs": ("documents", "doc_id"), "pages": ("pages", "page_id"), "vecs": ("embeddings", "vec_id")}


def node_table(spark: SparkSession, d: str, name: str, pairs: DataFrame | None = None) -> DataFrame:
    """All nodes, isolated ones too."""
    if name in _KEYS:
        t, k = _KEYS[name]
        return load(spark, d, t).select(F.col(k).cast("bigint").alias("node_id")).distinct()
    if name == "chat":
        return load(spark, d, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).cast("bigint").alias("node_id")).distinct()
    if name == "trade":
        shift = load(spark, d, "customer").agg((F.max("c_custkey") + 1).alias("shift"))
        sellers = load(spark, d, "supplier").join(F.broadcast(shift)).select((F.col("s_suppkey") + F.col("shift")).alias("node_id"))
        return load(spark, d, "customer").select(F.col("c_custkey").alias("node_id")).unionByName(sellers)
    return _nodes_of(pairs if pairs is not None else PAIRS[name](spark, d))


def graph(spark: SparkSession, d: str, name: str, rule: str = "reciprocal") -> Graph:
    pairs = PAIRS[name](spark, d)
    return Graph(node_table(spark, d, name, pairs), weights(pairs, rule))


# ---- helpers on graphs ------------------------------------------------------------------------------
def in_degree(edges: DataFrame) -> DataFrame:
    return edges.groupBy(F.col("dst").alias("node_id")).agg(F.count("*").alias("in_degree"))


def out_degree(edges: DataFrame) -> DataFrame:
    return edges.groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("out_degree"))


#: Edges up to which one task may hold a graph.
ONE_TASK = 4_000_000


def smallest_reachable(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For each position the smallest one of its component, by smallest neighbours and jumps."""
    label = np.arange(n)
    while True:
        new = label.copy()
        np.minimum.at(new, a, label[b])
        np.minimum.at(new, b, label[a])
        new = np.minimum(new, new[new])
        if (new == label).all():
            return label
        label = new


def _in_one_task(edges: DataFrame, nodes: DataFrame, kernel, schema: str, label: str | None = None) -> DataFrame:
    """Run kernel(ids, src positions, dst positions) on a graph of checked size, with the column ``label`` of the nodes behind
    where one is named. Edges that have an end outside the nodes are left out."""
    e = edges.select(F.lit(0).alias("g"), F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(None).cast("bigint").alias("c"))
    v = nodes.select(F.lit(0).alias("g"), F.col("node_id").alias("a"), F.lit(None).cast("bigint").alias("b"), (F.col(label) if label else F.lit(None)).cast("bigint").alias("c"))

    def run(rows: pa.Table) -> pa.Table:
        own = rows.filter(rows["b"].is_null())
        ids, first = np.unique(own["a"].to_numpy(), return_index=True)
        more = [own["c"].to_numpy()[first]] if label else []
        rows = rows.select(["a", "b"]).filter(rows["b"].is_valid())
        ends = []
        for side in ("a", "b"):
            x = rows[side].to_numpy()
            at = np.minimum(np.searchsorted(ids, x), max(len(ids) - 1, 0))
            ends.append((at, ids[at] == x if len(ids) else np.zeros(len(x), bool)))
        known = ends[0][1] & ends[1][1]
        a, b = (at if known.all() else at[known] for at, _ in ends)
        return pa.Table.from_pandas(kernel(ids, a, b, *more), preserve_index=False)

    return e.unionByName(v).groupBy("g").applyInArrow(run, schema)


def connected(edges: DataFrame, nodes: DataFrame, max_rounds: int = 1000, one_task: int = ONE_TASK) -> DataFrame:
    """(node_id, component): the smallest node reachable along edges in either direction, by smallest labels and jumps.

    Graphs of up to ``one_task`` edges are done by one task, larger ones by joins."""
    both = cut(symmetrize(edges))
    if both.count() <= one_task:
        return _in_one_task(both, nodes, lambda ids, a, b: pd.DataFrame({"node_id": ids, "component": ids[smallest_reachable(len(ids), a, b)]}), "node_id long, component long")
    label = cut(nodes.select("node_id", F.col("node_id").alias("component")))
    for _ in range(max_rounds):
        best = both.join(label, both.src == label.node_id).groupBy(F.col("dst").alias("node_id")).agg(F.min("component").alias("m"))
        step = label.join(best, "node_id", "left").select("node_id", F.least("component", F.coalesce("m", "component")).alias("component"))
        jump = step.join(step.select(F.col("node_id").alias("component"), F.col("component").alias("c2")), "component").select("node_id", F.least("component", "c2").alias("component"))
        new = cut(jump)
        changed = new.join(label.withColumnRenamed("component", "old"), "node_id").where("component <> old").limit(1).count()
        label = new
        if not changed:
            return label
    raise RuntimeError(f"components are not settled after {max_rounds} rounds")


def k_hop(edges: DataFrame, start: DataFrame, hops: int) -> DataFrame:
    """(node_id, hop): nodes within ``hops`` steps along edges, with the fewest steps."""
    seen = start.select("node_id", F.lit(0).alias("hop"))
    front = seen
    for h in range(1, hops + 1):
        new = front.join(edges, front.node_id == edges.src).select(F.col("dst").alias("node_id")).distinct().join(seen, "node_id", "left_anti").withColumn("hop", F.lit(h))
        front = cut(new)
        seen = seen.unionByName(front)
    return seen


def triangles(pairs: DataFrame) -> DataFrame:
    """One row: triangles of the undirected graph. Edges point from the node of lower degree to the other, so hubs have few."""
    u = symmetrize(pairs)
    deg = u.groupBy("src").agg(F.count("*").alias("d"))
    low = u.join(deg, "src").join(deg.select(F.col("src").alias("dst"), F.col("d").alias("e")), "dst").where("struct(d, src) < struct(e, dst)").select("src", "dst")
    wedge = low.join(low.select("src", F.col("dst").alias("w")), "src").where("dst < w")
    ends = symmetrize(low).select(F.col("src").alias("dst"), F.col("dst").alias("w"))
    return wedge.join(ends, ["dst", "w"]).agg(F.count("*").alias("triangles"))


def realization(edges: DataFrame, state: int, i: int) -> DataFrame:
    """The edges that are live in realization ``i`` of a base state."""
    from fairseed.functions.coin import is_live

    return with_coin(edges.withColumn("_i", F.lit(i).cast("bigint")), "coin", state, ["_i", "src", "dst"]).drop("_i").where(is_live(F.col("coin"), F.col("p_num"), F.col("p_den")))


def realization_logprob(edges: DataFrame) -> DataFrame:
    """One row (logprob) of edges with a column ``kept``."""
    p = F.col("p_num") / F.col("p_den")
    return edges.agg(F.sum(F.when(F.col("kept"), F.ln(p)).otherwise(F.ln(1 - p))).alias("logprob"))


def batches_of(total: int, size: int) -> Iterator[tuple[int, int]]:
    for lo in range(0, total, size):
        yield lo, min(total, lo + size)
