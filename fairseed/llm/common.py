"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

import binascii
import contextlib
import hashlib
import os
import secrets
import struct
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.shipping import ship

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_ASCII_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a folder of this machine only where none is set, as in tests."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="fairseed-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage: the rows are written to the shared folder and survive lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def held_out(doc_id: Column) -> Column:
    """Rows that no model may learn from: crc32 of the id as text leaves 1 when divided by 3; false without an id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def held_out_py(doc_id: int) -> bool:
    return binascii.crc32(str(doc_id).encode()) % 3 == 1


def ascii_lower(data: bytes) -> bytes:
    return data.translate(_ASCII_LOWER)


def hashed_share(df: DataFrame, key: Column, limit: int) -> DataFrame:
    """About ``limit`` rows of ``df``, all if it has no more: those whose hashed key is below a threshold that a count
    sets. No row moves for it, and the same keys are taken on every run."""
    n = df.count()
    return df if n <= limit else df.where(F.pmod(F.xxhash64(key), F.lit(1 << 40)) < int(limit / n * (1 << 40)))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, limit: int) -> DataFrame:
    """At most ``limit`` labelled documents that are not held out, (_text, _y, doc_id). The sample is the same on
    every run: ids below a hash threshold, then the first by hash. Rows that repeat an id count as one, whose text
    is the least by hash; rows without an id or a label are not learned from."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & ~held_out(F.col("doc_id")))
    ids = hashed_share(known.groupBy("doc_id").agg(F.max(label).alias("_y")), F.col("doc_id"), limit).orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    text = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("_text")).join(F.broadcast(ids), "doc_id")
    one = text.groupBy("doc_id").agg(F.min(F.struct(F.xxhash64("_text").alias("h"), "_text")).alias("_t"), F.max("_y").cast("int").alias("_y"))
    return one.select(F.col("_t._text").alias("_text"), "_y", "doc_id")


def texts_of(batch: pa.RecordBatch, column: int) -> Iterator[str]:
    for x in batch.column(column):
        yield x.as_py() or ""


def batch_of(schema: pa.Schema, columns: Iterable) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


# ---- word hashes ------------------------------------------------------------------------------
_SEP = np.zeros(256, bool)
_SEP[[9, 10, 11, 12, 13, 32]] = True
#: Masks of the first 0 to 8 bytes of a little-endian number.
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Words of more bytes are hashed one by one.
_LONG = 256
#: For hashes that are only compared within this process.
LOCAL_KEY = secrets.randbits(64)


def new_key() -> int:
    """A key that no one could know when the texts were written, so that no texts are made to collide."""
    return secrets.randbits(64)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words whose output bits all depend on all input bits."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_bounds(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words: runs of bytes other than blanks and the control characters 9 to 13."""
    sep = np.ones(len(data) + 2, bool)
    np.take(_SEP, np.frombuffer(data, np.uint8), out=sep[1:-1])
    edge = np.flatnonzero(sep[1:] != sep[:-1])
    return edge[::2], edge[1::2]


def word_hashes(data: bytes, key: int, bounds: tuple[np.ndarray, np.ndarray] | None = None) -> np.ndarray:
    """A keyed 64-bit hash of each word, in order: eight bytes at a time through ``mix64``, so that equal sums of bytes, or of
    their multiples, mean nothing."""
    start, end = bounds or word_bounds(data)
    length = end - start
    padded = data + bytes(8)
    lanes = np.ndarray((len(padded) - 7,), "<u8", padded, 0, (1,))
    secret = np.uint64(key)
    h = mix64(length.astype(np.uint64) ^ secret)
    row = np.flatnonzero(length <= _LONG)
    at = 0
    while len(row):
        lane = lanes[start[row] + at] & _FIRST[np.minimum(length[row] - at, 8)]
        with np.errstate(over="ignore"):
            h[row] = mix64((h[row] ^ lane) * np.uint64(0x9E3779B97F4A7C15) + secret)
        at += 8
        row = row[length[row] > at]
    for k in np.flatnonzero(length > _LONG).tolist():
        h[k] = int.from_bytes(hashlib.blake2b(data[start[k] : end[k]], digest_size=8, key=key.to_bytes(8, "little")).digest(), "little")
    return h


def digest_pair(data: bytes) -> tuple[int, int]:
    """128 bits of BLAKE2 as two signed numbers."""
    return struct.unpack("<qq", hashlib.blake2b(data, digest_size=16).digest())


def shingle_hashes(words: np.ndarray, k: int, short: bool = True) -> np.ndarray:
    """Hashes of all runs of k words in order; of the whole sequence if it is shorter and ``short``."""
    if len(words) == 0:
        return words
    if len(words) < k:
        if not short:
            return np.empty(0, np.uint64)
        k = len(words)
    h = np.full(len(words) - k + 1, k, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(k):
            h = mix64(h * np.uint64(0x9E3779B97F4A7C15) + words[i : len(words) - k + 1 + i])
    return h


class Scratch:
    """Tables in the shared folder that are removed when the work is done."""

    def __init__(self, spark: SparkSession):
        self.spark, self.tables = spark, []

    def __enter__(self) -> Scratch:
        return self

    def keep(self, df: DataFrame) -> DataFrame:
        """Cut the lineage: the rows are written and read again, and survive lost executors."""
        path = f"{shared_dir(self.spark)}/scratch-{uuid.uuid4().hex}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.tables.append((out, path))
        return out

    def drop(self, *done: DataFrame) -> None:
        """Remove the files of kept tables that are no longer read."""
        gone = [(t, p) for t, p in self.tables if any(t is d for d in done)]
        remove(self.spark, *[p for _, p in gone])
        self.tables = [(t, p) for t, p in self.tables if not any(t is d for d in done)]

    def __exit__(self, *_) -> None:
        remove(self.spark, *[p for _, p in self.tables])


def remove(spark: SparkSession, *paths: str) -> None:
    hadoop = spark.sparkContext._jsc.hadoopConfiguration()
    for p in paths:
        path = spark._jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(hadoop).delete(path, True)


@contextlib.contextmanager
def step_by_step(spark: SparkSession) -> Iterator[None]:
    """Inside, the shuffle files of a step go as soon as its result is written, and plans don't change with the size of the
    tables: only what is bounded, and marked so, is broadcast."""
    wanted = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k, None) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)
