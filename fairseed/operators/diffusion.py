"""Forward diffusion: cascades, reachability in fixed realizations, Monte Carlo and exact evaluation.

A realization is never stored: an edge is live iff its coin falls below its probability, so a cascade in rounds
and a reachability search over the same coins visit the same nodes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.functions.coin import FULL, base, is_live, with_coin
from fairseed.operators.csr import Csr
from fairseed.sources.tables import cut

#: Largest edge table that is sent to workers as arrays; beyond it the join forms run.
ARRAY_EDGES = 20_000_000


def cascade(edges: DataFrame, seeds: DataFrame, runs: int, seed: int = 42, model: str = "ic", max_steps: int = 100_000) -> DataFrame:
    """(i, node_id, step): a node activated in a step gets one try on each out-neighbour in the next.

    Join form: only the frontier moves; the edge side keeps its partitioning. Model 'lt' keeps at most one
    in-edge of each node, drawn by one coin. A cascade that goes on after ``max_steps`` is an error."""
    spark = edges.sparkSession
    state = base(seed, 11)
    i = spark.range(runs).select(F.col("id").alias("i"))
    seen = cut(i.crossJoin(F.broadcast(seeds.select("node_id").distinct())).withColumn("step", F.lit(0)))
    front, parts = seen, [seen]
    for step in range(1, max_steps + 1):
        tried = front.join(edges, front.node_id == edges.src)
        if model == "lt":
            kept = with_coin(tried, "_c", state, ["i", "dst"]).where((F.col("_c") * F.col("p_den")) / F.lit(FULL) >= F.col("pos")).where((F.col("_c") * F.col("p_den")) / F.lit(FULL) < F.col("pos") + 1)
        else:
            kept = with_coin(tried, "_c", state, ["i", "src", "dst"]).where(is_live(F.col("_c"), F.col("p_num"), F.col("p_den")))
        new = kept.select("i", F.col("dst").alias("node_id")).distinct().join(seen.select("i", "node_id"), ["i", "node_id"], "left_anti")
        front = cut(new.withColumn("step", F.lit(step)))
        if front.isEmpty():
            break
        parts.append(front)
        seen = seen.unionByName(front)
    else:
        raise RuntimeError(f"cascades go on after {max_steps} steps")
    return seen


def reach(spark: SparkSession, csr: Csr, seeds: list[int], lo: int, hi: int, seed: int = 42, model: str = "ic") -> DataFrame:
    """(i, node_id): the nodes reachable from the seeds in realizations lo..hi-1, array form without a shuffle."""
    shared = spark.sparkContext.broadcast(csr if model == "lt" else csr.half(True))
    state = base(seed, 11)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = shared.value
        for b in batches:
            for part in np.array_split(b.column(0).to_numpy(), max(1, b.num_rows // 256)):
                i, node = g.forward(part, np.array(seeds, np.int64), state, model)
                yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(g.ids[node])], names=["i", "node_id"])

    return spark.range(lo, hi, 1, max(1, min(spark.sparkContext.defaultParallelism, (hi - lo) // 64))).mapInArrow(run, "i long, node_id long")


def spread_mc(reached: DataFrame, runs: int) -> DataFrame:
    """One row (mean, se, runs) of the number of reached nodes."""
    n = reached.groupBy("i").agg(F.count("*").alias("n"))
    return n.agg(F.sum("n").alias("s"), F.sum(F.col("n") * F.col("n")).alias("q")).select((F.col("s") / runs).alias("mean"), F.sqrt(F.greatest((F.col("q") / runs - F.pow(F.col("s") / runs, F.lit(2.0))) / max(1, runs - 1), F.lit(0.0))).alias("se"), F.lit(runs).alias("runs"))


def community_reach(reached: DataFrame, members: DataFrame, runs: int) -> DataFrame:
    """(lens_id, comm_id, x): mean number of reached members of each community that is reached at all."""
    return reached.join(members, "node_id").groupBy("lens_id", "comm_id").agg((F.count("*") / F.lit(float(runs))).alias("x"))


def spread_exact(spark: SparkSession, edges: list[tuple[int, int, float]], seeds: list[int], nodes: list[int]) -> DataFrame:
    """(realization, probability, node_id) over all subsets of at most 16 edges; aggregate it for exact spreads."""
    if len(edges) > 16:
        raise ValueError("only for at most 16 edges")
    at = {v: k for k, v in enumerate(nodes)}
    src, dst, p = np.array([at[e[0]] for e in edges], int), np.array([at[e[1]] for e in edges], int), np.array([e[2] for e in edges])
    start = [at[s] for s in seeds]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows: list[tuple[int, float, int]] = []
            for g in b.column(0).to_pylist():
                live = np.array([g >> k & 1 for k in range(len(src))], bool)
                prob = float(np.prod(np.where(live, p, 1 - p)))
                on = np.zeros(len(nodes), bool)
                on[start] = True
                while True:
                    new = on.copy()
                    new[dst[live & on[src]]] = True
                    if (new == on).all():
                        break
                    on = new
                rows += [(g, prob, nodes[k]) for k in np.flatnonzero(on)]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], names=["realization", "probability", "node_id"])

    return spark.range(1 << len(edges)).mapInArrow(run, "realization long, probability double, node_id long")


