"""A generator of graphs with planted communities and power-law degrees, also as a data source.

Degrees and community sizes come from inverse distribution functions of coins. Each node gives most of its
edge ends to partners in its own community and the rest to the whole graph, so every row can be made on its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from fairseed.functions.coin import FULL, absorb_np, base


def _sizes(n: int, tau: float, least: int, most: int, seed: int) -> np.ndarray:
    """Community sizes from a power law, in order, up to n nodes; the last one takes what is left."""
    u = (absorb_np(np.full(n // least + 1, base(seed, 41), np.int64), np.arange(n // least + 1)) + 0.5) / FULL
    a, b = float(least) ** (1 - tau), float(most) ** (1 - tau)
    size = np.floor((a - u * (a - b)) ** (1 / (1 - tau))).astype(np.int64)
    end = np.cumsum(size)
    k = int(np.searchsorted(end, n))
    end = np.append(end[:k], n)
    return np.diff(end, prepend=0)


def _degrees(v: np.ndarray, n: int, tau: float, seed: int) -> np.ndarray:
    """Edge ends that the nodes start, from a power law."""
    u = (absorb_np(np.full(len(v), base(seed, 42), np.int64), v) + 0.5) / FULL
    a, b = 2.0 ** (1 - tau), float(max(4, int(n**0.5) * 2)) ** (1 - tau)
    return np.floor((a - u * (a - b)) ** (1 / (1 - tau))).astype(np.int64)


def planted(lo: int, hi: int, n: int, mu: float, tau1: float, tau2: float, seed: int) -> Iterator[tuple[int, int, int]]:
    """(src, dst, community of src) of the edges that nodes lo..hi-1 start; both directions are added later."""
    size = _sizes(n, tau2, max(8, n // 64), max(16, n // 4), seed)
    first = np.concatenate([[0], np.cumsum(size)])
    v = np.arange(lo, hi)
    degree = _degrees(v, n, tau1, seed)
    own = np.searchsorted(first, v, side="right") - 1
    for node, deg, c in zip(v.tolist(), degree.tolist(), own.tolist(), strict=True):
        k = np.arange(deg)
        h = absorb_np(absorb_np(np.full(deg, base(seed, 43), np.int64), np.full(deg, node)), k)
        out = absorb_np(h, np.full(deg, 1)) < mu * FULL
        other = np.where(out, absorb_np(h, np.full(deg, 2)) % n, first[c] + absorb_np(h, np.full(deg, 3)) % size[c])
        for w in other.tolist():
            if w != node:
                yield node, w, c


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n = 1 << int(options.get("exponent", 10))
        self.args = (self.n, float(options.get("mu", 0.1)), float(options.get("tau1", 2.5)), float(options.get("tau2", 1.5)), int(options.get("seed", 42)))

    def partitions(self) -> list[InputPartition]:
        step = max(256, self.n // 64)
        return [InputPartition((lo, min(self.n, lo + step))) for lo in range(0, self.n, step)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        yield from planted(*partition.value, *self.args)


class PlantedSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "src bigint, dst bigint, comm_id bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    from fairseed.shipping import ship

    ship(spark)
    spark.dataSource.register(PlantedSource)


def planted_graph(spark: SparkSession, exponent: int, mu: float = 0.1, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """(undirected pairs, (node_id, comm_id)) of 2**exponent nodes."""
    from fairseed.operators.graphs import symmetrize

    register(spark)
    rows = spark.read.format("planted").option("exponent", str(exponent)).option("mu", str(mu)).option("seed", str(seed)).load()
    n = 1 << exponent
    first = np.concatenate([[0], np.cumsum(_sizes(n, 1.5, max(8, n // 64), max(16, n // 4), seed))])
    comm = F.lit(-1)
    for k, a in enumerate(first[:-1].tolist()):
        comm = F.when(F.col("id") >= a, k).otherwise(comm) if k == 0 else F.when(F.col("id") >= a, F.lit(k)).otherwise(comm)
    return symmetrize(rows), spark.range(n).select(F.col("id").alias("node_id"), comm.cast("bigint").alias("comm_id"))


def planted_on(keys: DataFrame, exponent: int, mu: float = 0.1, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """(undirected pairs, (node_id, comm_id)) of 2**exponent classes of the numbers in the one column of ``keys``, which
    are their remainders. Every number takes part: it belongs to one of the edge ends that its class starts, and the sum of
    the coins of an end's numbers draws the partner, mostly in the class's own community. Ends without a number stay open."""
    from fairseed.operators.graphs import symmetrize
    from fairseed.shipping import ship

    spark, n = keys.sparkSession, 1 << exponent
    ship(spark)
    size = _sizes(n, 1.5, max(8, n // 64), max(16, n // 4), seed)
    first = np.concatenate([[0], np.cumsum(size)])

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        degree = _degrees(np.arange(n), n, 2.5, seed)
        for b in batches:
            x = b.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            low, high = x & (FULL - 1), x >> 32 & (FULL - 1)
            coin, slot = (absorb_np(absorb_np(np.full(len(x), base(seed, purpose), np.int64), low), high) for purpose in (44, 45))
            yield pa.RecordBatch.from_arrays([pa.array(x % n), pa.array(slot % degree[x % n]), pa.array(coin)], names=["src", "k", "coin"])

    def partners(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v, k, h = (c.to_numpy(zero_copy_only=False) for c in b.columns)
            h = absorb_np(absorb_np(np.full(len(v), base(seed, 43), np.int64), v), k) ^ h
            own = np.searchsorted(first, v, side="right") - 1
            out = absorb_np(h, np.full(len(v), 1)) < mu * FULL
            other = np.where(out, absorb_np(h, np.full(len(v), 2)) % n, first[own] + absorb_np(h, np.full(len(v), 3)) % size[own])
            yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(other)], names=["src", "dst"])

    drawn = keys.toDF("key").where("key is not null").mapInArrow(ends, "src long, k long, coin long").groupBy("src", "k").agg((F.sum("coin") % F.lit(FULL)).alias("coin"))
    community = np.repeat(np.arange(len(size)), size)
    truth = spark.createDataFrame(list(enumerate(community.tolist())), "node_id long, comm_id long")
    return symmetrize(drawn.mapInArrow(partners, "src long, dst long")), truth
