"""The portable coin: one 32-bit hash of integer keys, the same in Spark, DuckDB and numpy.

All arithmetic stays below 2**63. ``mix`` is a chain of bijections of 32-bit words; a key is absorbed by
mixing it into the state. The first keys (seed, stream, lens) form a base that a search computes once.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The word mask and the two odd multipliers.
MASK = (1 << 32) - 1
M1, M2 = 2146121005, 739982445
FULL = 1 << 32


def _mix_steps(h, xor, shift):
    h = (xor(h, shift(h, 16)) * M1) & MASK
    h = (xor(h, shift(h, 15)) * M2) & MASK
    return xor(h, shift(h, 16))


def absorb(state: int, key: int) -> int:
    """Plain integers; keys beyond 32 bits are absorbed as two words."""
    key = int(key)
    if key >> 32:
        state = absorb(state, key >> 32)
    return _mix_steps(state ^ (key & MASK), lambda a, b: a ^ b, lambda a, k: a >> k)


def base(*keys: int) -> int:
    """State after all keys; never zero, as zero is a fixed point of the mixing."""
    h = 0
    for k in keys:
        h = absorb(h, k + 1)
    return h or 1


def absorb_np(state: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Vectorised for keys below 2**32."""
    return _mix_steps(np.bitwise_xor(state, key), np.bitwise_xor, np.right_shift)


def absorb_words(state: np.ndarray, key: np.ndarray) -> np.ndarray:
    """``absorb_np`` for unsigned 32-bit words, whose products keep their low words only."""
    h = state ^ key
    for m, shift in ((M1, 16), (M2, 15)):
        h ^= h >> np.uint32(shift)
        h *= np.uint32(m)
    h ^= h >> np.uint32(16)
    return h


def with_coin(df: DataFrame, out: str, state: Column | int, keys: Sequence[str | Column]) -> DataFrame:
    """Add column ``out``: ``state`` after absorbing ``keys``. Each line of the mixing is a projection of its own,
    so that no expression is written twice."""
    df = df.withColumn(out, state if isinstance(state, Column) else F.lit(state).cast("long"))
    for k in keys:
        key = F.col(k) if isinstance(k, str) else k
        df = df.withColumn(out, F.col(out).bitwiseXOR(key.cast("long")))
        df = df.withColumn(out, (F.col(out).bitwiseXOR(F.shiftright(out, 16)) * M1).bitwiseAND(F.lit(MASK)))
        df = df.withColumn(out, (F.col(out).bitwiseXOR(F.shiftright(out, 15)) * M2).bitwiseAND(F.lit(MASK)))
        df = df.withColumn(out, F.col(out).bitwiseXOR(F.shiftright(out, 16)))
    return df


def coin_sql(source: str, out: str, state: str, keys: Sequence[str]) -> str:
    """DuckDB SELECT over ``source`` (a table or query in brackets) that adds the same column."""
    items, h = [], f"({state})::BIGINT"
    for n, k in enumerate(keys):
        a, b, c, d = (f"_{out}{n}{x}" for x in "abcd")
        items += [f"xor({h}, ({k})::BIGINT) AS {a}", f"(xor({a}, {a} >> 16) * {M1}) & {MASK} AS {b}", f"(xor({b}, {b} >> 15) * {M2}) & {MASK} AS {c}", f"xor({c}, {c} >> 16) AS {d}"]
        h = d
    hidden = ", ".join(i.rsplit(" AS ", 1)[1] for i in items)
    return f"(SELECT * EXCLUDE ({hidden}), {h} AS {out} FROM (SELECT *, {', '.join(items)} FROM {source}))" if items else f"(SELECT *, {h} AS {out} FROM {source})"


def is_live(coin: Column, p_num: Column, p_den: Column) -> Column:
    """An edge is kept if its coin falls below its probability."""
    return coin * p_den < p_num * F.lit(FULL)
