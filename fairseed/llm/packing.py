"""Harmonic packing: documents as token pieces in sequences of at most ``CAPACITY`` tokens.

Class j holds the pieces of more than C/(j+1) and at most C/j tokens; a bin of class j takes just j of
them, so a worker fills its bins without looking at other workers and without a shuffle. Documents may
be cut: whole sequences come off first, and what is left is cut at the next class boundary as long as
its own class would leave much padding. Pieces in bins that a worker could not fill are laid end to end
and cut at sequence ends; only the very last sequence of a worker is short.
"""

from __future__ import annotations

import functools
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CAPACITY = 1024
#: Pieces of at most CAPACITY / CLASSES tokens share one class that is filled to the brim.
CLASSES = 64
#: A piece is cut further while its class would pad more than this share of a bin.
PADDING = 1 / 24
END_ID = 0


def byte_alphabet() -> dict[str, int]:
    """The byte-level alphabet: printable Latin-1 bytes stand for themselves, others for 256, 257, ..."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(other)}


#: Fixed value: the word pattern of byte-level vocabularies.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


@functools.lru_cache(2)
def encoder(path: str):
    """text to an id array, as the tokenizers library gives it for the file at ``path``.

    A plain byte-level vocabulary whose ids are its merge ranks is read into tiktoken, which gives the same
    ids about three times as fast; any other file is left to tokenizers itself."""
    spec = json.load(open(path, encoding="utf-8"))
    model, pre, special = spec["model"], spec["pre_tokenizer"] or {}, spec["added_tokens"]
    vocab, merges = model["vocab"], [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model.get("merges", ())]
    odd = ("unk_token", "continuing_subword_prefix", "end_of_word_suffix", "dropout", "fuse_unk", "byte_fallback", "ignore_merges")
    plain = (
        model["type"] == "BPE" and not any(model.get(k) for k in odd) and spec["normalizer"] is None and spec["post_processor"] is None
        and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
        and not any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] for t in special)
        and all(vocab.get(a + b) == 256 + i for i, (a, b) in enumerate(merges))
    )
    if plain:
        import tiktoken

        letters, own = byte_alphabet(), {t["content"] for t in special}
        ranks = {bytes(letters[c] for c in t): i for t, i in vocab.items() if t not in own}
        fast = tiktoken.Encoding("read", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={t["content"]: t["id"] for t in special})
        return lambda text: fast.encode_to_numpy(text, allowed_special="all")
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(path)
    slow.no_truncation()
    slow.no_padding()
    return lambda text: np.array(slow.encode(text, add_special_tokens=False).ids, np.uint32)


def cut_lengths(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the pieces of a document of n tokens."""
    out = [capacity] * (n // capacity)
    rest = n % capacity
    while rest:
        j = capacity // rest
        if rest <= capacity // CLASSES or capacity - j * rest <= capacity * PADDING:
            out.append(rest)
            break
        head = capacity // (j + 1)
        out.append(head)
        rest -= head
    return out


class Packer:
    """Bins of one worker. A piece is (key, start, length); ``add`` and ``close`` give (piece, sequence, offset)."""

    def __init__(self, capacity: int = CAPACITY, first: int = 0):
        self.capacity, self.next = capacity, first
        self.open: dict[int, list] = {}
        self.used: dict[int, int] = {}

    def _emit(self, pieces: list) -> Iterator[tuple]:
        at = 0
        for p in pieces:
            yield p, self.next, at
            at += p[2]
        self.next += 1

    def add(self, piece: tuple) -> Iterator[tuple]:
        n = piece[2]
        j = min(self.capacity // n, CLASSES)
        rows = self.open.setdefault(j, [])
        used = self.used.get(j, 0)
        if used + n > self.capacity:  # only in the class of the smallest pieces
            yield from self._emit(rows)
            rows, used = self.open.__setitem__(j, new := []) or new, 0
        rows.append(piece)
        self.used[j] = used + n
        if j < CLASSES and len(rows) == j or self.used[j] == self.capacity:
            yield from self._emit(rows)
            self.open[j], self.used[j] = [], 0

    def close(self) -> Iterator[tuple]:
        rows, used = [], 0
        for j in sorted(self.open):
            for key, start, n in self.open[j]:
                while n:
                    take = min(n, self.capacity - used)
                    rows.append((key, start, take))
                    start, n, used = start + take, n - take, used + take
                    if used == self.capacity:
                        yield from self._emit(rows)
                        rows, used = [], 0
        if rows:
            yield from self._emit(rows)
        self.open, self.used = {}, {}


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, ids: bool = False) -> DataFrame:
    """Return the pieces of all rows of ``docs(doc_id, text)``; with ``ids`` also their token ids.

    A document is its ids and then id 0; a null or empty text is that one id. A row that repeats an id is
    packed again like any other row. Sequence ids hold the partition in their upper bits: rows of one
    partition never wait for another, and a task that is run again gives the same pieces. An empty table
    gives an empty result; other columns are ignored, whatever their names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer)
        task = TaskContext.get()
        packer = Packer(capacity, (task.partitionId() if task else 0) << 40)
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        # A piece waits in an open bin with its ids, so that the last ones may be cut again; at most CLASSES**2 / 2 wait.
        def rows(found) -> Iterator[tuple]:
            for ((doc, total, tokens, base), start, n), sequence, offset in found:
                own = tokens[start - base : start - base + n]
                yield doc, start, n, zlib.crc32(own.tobytes()), total, sequence, offset, own

        def batch(out: list) -> pa.RecordBatch:
            cols = [pa.array(c, pa.int64()) for c in list(zip(*out, strict=True))[:7]]
            extra = [pa.array([x[7].astype(np.int32) for x in out], pa.list_(pa.int32()))] if ids else []
            return pa.RecordBatch.from_arrays([*cols, *extra], names=[*names, *["ids"] * ids])

        out: list = []
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                tokens = np.append(encode(text.as_py() or ""), END_ID).astype("<u4")
                start = 0
                for n in cut_lengths(len(tokens), capacity):
                    own = tokens if n == len(tokens) else tokens[start : start + n].copy()
                    out.extend(rows(packer.add(((doc, len(tokens), own, start), start, n))))
                    start += n
                if len(out) >= 4096:
                    yield batch(out)
                    out = []
        out.extend(rows(packer.close()))
        if out:
            yield batch(out)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, SCHEMA + ", ids array<int>" * ids)


def padding_share(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Sequences, tokens and padding; a sequence is padded to ``capacity`` unless its size is a power of two."""
    used = pieces.groupBy("sequence_id").agg(F.sum("length").alias("used"))
    power = F.col("used").bitwiseAND(F.col("used") - 1) == 0
    size = F.when(power, F.col("used")).otherwise(F.lit(capacity))
    return used.agg(F.count("*").alias("sequences"), F.sum("used").alias("tokens"), F.sum(size - F.col("used")).alias("padding"))
