"""Adjacency arrays of a graph that fits an executor, with vectorised forward and backward searches.

All searches of a batch advance together: a frontier of (search, node) pairs is expanded at once, edges are
tossed as one array, and pairs already seen are dropped by a sorted merge. Memory is that of the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from fairseed.functions.coin import FULL, absorb_np, absorb_words


class TooLarge(ValueError):
    """A table is larger than what may be held as arrays."""


#: Distinct probabilities of a graph up to which its edges carry a short number of theirs.
KINDS = 1 << 16
#: Edges that are tossed at once; their numbers fit a core's cache.
SLICE = 1 << 15
#: Edges, or rows of members, that come to the driver at once.
CHUNK = 250_000


def chunks(df: DataFrame, rows: int) -> Iterator[list[np.ndarray]]:
    """The columns of a table of ``rows`` whole numbers, packed, a partition at a time."""

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([c.to_numpy(zero_copy_only=False).astype(np.int64).tobytes()], pa.binary()) for c in b.columns], names=b.schema.names)

    bytes_ = df.mapInArrow(packed, ", ".join(f"{c} binary" for c in df.columns))
    for row in bytes_.coalesce(max(1, rows // CHUNK)).toLocalIterator(prefetchPartitions=True):
        yield [np.frombuffer(x, np.int64) for x in row]


def gathered(df: DataFrame) -> list[np.ndarray]:
    """The columns of a table of whole numbers as arrays, which is all that the driver holds of it."""
    n, at = df.count(), 0
    columns = [np.empty(n, np.int64) for _ in df.columns]
    for part in chunks(df, n):
        for column, v in zip(columns, part, strict=True):
            column[at : at + len(v)] = v
        at += len(part[0])
    if at != n:
        raise ValueError(f"{n} rows were counted but {at} came")
    return columns


class Limits:
    """Limits of edges as places in the table of the distinct ones."""

    def __init__(self, code: np.ndarray, table: np.ndarray):
        self.code, self.table = code, table

    def __len__(self) -> int:
        return len(self.code)

    def __getitem__(self, k):
        return self.table[self.code[k]]

    def __array__(self, dtype=None, copy=None) -> np.ndarray:
        return self.table[self.code].astype(dtype or np.int64)

    def __eq__(self, other) -> np.ndarray:
        return np.asarray(self) == np.asarray(other)

    def __ne__(self, other) -> np.ndarray:
        return np.asarray(self) != np.asarray(other)

    __hash__ = None


def _limit(num: np.ndarray, den: np.ndarray) -> np.ndarray:
    """2**32 * p rounded up: a coin below it is a live edge, the same test as coin * den < num * 2**32."""
    limit = (num.astype(object) * FULL + den - 1) // den if len(num) and int(num.max()) >= 1 << 30 else -(-(num * FULL) // den)
    return np.asarray(limit, np.int64)


def unpacked(key: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(where the edges of each target start, sources, places of limits) of sorted edges as numbers. The sources are written
    where the numbers lie, behind the place that is read, and what is left of it is given back: ``key`` is used up."""
    m, at = len(key), np.searchsorted(key, np.arange(n + 1) * n * KINDS)
    code = np.empty(m, np.uint16)
    for lo in range(0, m, CHUNK):
        pair, code[lo : lo + CHUNK] = np.divmod(key[lo : lo + CHUNK], KINDS)
        key.view(np.int32)[lo : lo + len(pair)] = pair % n
    key.resize((m + 1) // 2, refcheck=False)
    return at, key.view(np.int32)[:m], code


class Csr:
    def __init__(self, ids: np.ndarray, src: np.ndarray, dst: np.ndarray, num: np.ndarray, den: np.ndarray):
        """``ids`` are sorted; edges are given by positions in it."""
        self.ids, self.n, self.m = ids, len(ids), len(src)
        limit = _limit(num, den)
        self.in_, self._out = self._sorted(dst, src, limit), self._sorted(src, dst, limit)

    def _sorted(self, key: np.ndarray, other: np.ndarray, limit: np.ndarray):
        order = np.argsort(key.astype(np.int64) * self.n + other, kind="stable")
        at = np.zeros(self.n + 1, np.int64)
        np.cumsum(np.bincount(key, minlength=self.n), out=at[1:])
        return at, other[order], limit[order]

    @classmethod
    def of(cls, nodes: DataFrame, edges: DataFrame, most: int) -> Csr:
        """From tables; refuses more than ``most`` edges. Edges come to the driver a partition at a time, as one number
        each if node positions and the place of the probability fit one, which the tasks make and which is sorted where it lies."""
        kinds = edges.groupBy("p_num", "p_den").count().limit(KINDS + 1).collect()
        m = edges.count() if len(kinds) > KINDS else sum(r["count"] for r in kinds)
        if m > most:
            raise TooLarge(f"{m} edges are too many for the array form")
        ids = np.sort(gathered(nodes.select("node_id"))[0])
        rows = edges.select("src", "dst", "p_num", "p_den")
        if len(kinds) > KINDS or len(ids) ** 2 * KINDS >= 1 << 63:
            src, dst, num, den = gathered(rows)
            kind = np.int32 if len(ids) < 1 << 31 else np.int64
            return cls(ids, np.searchsorted(ids, src).astype(kind), np.searchsorted(ids, dst).astype(kind), num, den)
        table = np.unique(_limit(np.array([r["p_num"] for r in kinds], np.int64), np.array([r["p_den"] for r in kinds], np.int64)))
        c = cls.__new__(cls)
        c.ids, c.n, c.m = ids, len(ids), m
        known = rows.sparkSession.sparkContext.broadcast((ids, table))

        def numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, table = known.value
            for b in batches:
                src, dst, num, den = (x.to_numpy() for x in b.columns)
                key = (np.searchsorted(ids, dst) * len(ids) + np.searchsorted(ids, src)) * KINDS + np.searchsorted(table, _limit(num, den))
                yield pa.RecordBatch.from_arrays([pa.array(key.astype(np.int64, copy=False))], names=["key"])

        key, at = np.empty(m, np.int64), 0
        for (part,) in chunks(rows.mapInArrow(numbered, "key long"), m):
            if at + len(part) > m:
                break
            key[at : at + len(part)] = part
            at += len(part)
        known.destroy()
        if at != m:
            raise ValueError(f"{m} edges were counted but {at} came")
        key.sort()
        at, other, code = unpacked(key, c.n)
        c.in_ = at, other, Limits(code, table)
        c._out = None
        return c

    @property
    def out(self):
        """The edges by their sources, made when they are first asked for: reverse searches never do."""
        if self._out is None:
            self._out = self._turned()
        return self._out

    def half(self, forward: bool) -> Csr:
        """The graph with the edges of one direction only, as it is sent to workers."""
        c = Csr.__new__(Csr)
        c.__dict__ = {**self.__dict__, "in_": None, "_out": self.out} if forward else {**self.__dict__, "_out": None if isinstance(self.in_[2], Limits) else self._out}
        return c

    def _turned(self):
        """The edges by their sources: those by targets are dealt to them piece by piece, so that each list stays in order."""
        at, src, limit = self.in_
        count = sum((np.bincount(src[lo : lo + CHUNK], minlength=self.n) for lo in range(0, self.m, CHUNK)), np.zeros(self.n, np.int64))
        start = np.concatenate([[0], np.cumsum(count)])
        free, other, code = start[:-1].copy(), np.empty_like(src), np.empty_like(limit.code)
        for lo in range(0, self.m, CHUNK):
            own = src[lo : lo + CHUNK]
            order = np.argsort(own, kind="stable")
            own = own[order]
            first = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            size = np.diff(first, append=len(own))
            place = free[own] + np.arange(len(own)) - np.repeat(first, size)
            free[own[first]] += size
            other[place] = np.searchsorted(at, lo + order, side="right") - 1
            code[place] = limit.code[lo : lo + CHUNK][order]
        return start, other, Limits(code, limit.table)

    def position(self, node: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ids, node)

    @staticmethod
    def _expand(table, node: np.ndarray):
        """(index of the frontier row, neighbour, limit, place in the list) of all neighbours."""
        at, other, limit = table
        count = at[node + 1] - at[node]
        row = np.repeat(np.arange(len(node)), count)
        place = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        k = at[node][row] + place
        return row, other[k], limit[k], place

    @property
    def even(self) -> np.ndarray | None:
        """The largest coin that passes at the in-edges of each node, if these are alike and pass at all; asked for once."""
        if not hasattr(self, "_even"):
            at, _, limit = self.in_
            code, table = (limit.code, limit.table) if isinstance(limit, Limits) else (limit, None)
            own = np.flatnonzero(np.diff(at))
            low, high = (f.reduceat(code, at[own]) for f in (np.minimum, np.maximum)) if len(own) else (code, code)
            top = (low if table is None else table[low]).astype(np.int64)
            self._even = None
            if (low == high).all() and (top > 0).all():
                self._even = np.zeros(self.n, np.int64)
                self._even[own] = np.minimum(top, FULL) - 1
        return self._even

    def _tossed(self, table, state: np.ndarray, node: np.ndarray, forward: bool):
        """(index of the frontier row, neighbour) of the live edges of ``node`` in realizations ``state``, some edges at a time.
        A coin absorbs the source of its edge, then the target."""
        at, other, limit = table
        begin, count = at[node], at[node + 1] - at[node]
        upto = np.cumsum(count)
        total = int(upto[-1]) if len(upto) else 0
        cuts = np.unique(np.concatenate([[0], np.searchsorted(upto, np.arange(SLICE, total, SLICE), side="right"), [len(node)]]))
        small = bool(self.n) and self.ids[0] >= 0 and self.ids[-1] < FULL and len(state) and state.min() >= 0 and state.max() < FULL
        word = self.ids.astype(np.uint32 if small else np.int64)
        state, absorb = (state.astype(np.uint32), absorb_words) if small else (state, absorb_np)
        if forward:
            state = absorb(state, word[node])
        # Alike in-edges are tossed against one number of their node instead of one each.
        top = None if forward or self.even is None else self.even[node].astype(word.dtype)
        rows, ends = [np.zeros(0, np.int64)], [other[:0]]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            c, last = count[lo:hi], upto[lo:hi]
            k = np.arange(last[0] - c[0], last[-1]) + np.repeat(begin[lo:hi] - last + c, c)
            u = other[k]
            coin = absorb(np.repeat(state[lo:hi], c), word[u])
            if not forward:
                coin = absorb(coin, np.repeat(word[node[lo:hi]], c))
            keep = np.flatnonzero(coin < limit[k] if top is None else coin <= np.repeat(top[lo:hi], c))
            rows.append(lo + np.searchsorted(last, last[0] - c[0] + keep, side="right"))
            ends.append(u[keep])
        return np.concatenate(rows), np.concatenate(ends)

    def _grow(self, search: np.ndarray, node: np.ndarray, live, stop: np.ndarray | None = None):
        """All (search, node) pairs reached; searches that meet a node of ``stop`` end there. Returns pairs and ended searches."""
        seen = front = np.unique(search * self.n + node)
        ended, over = np.zeros(0, np.int64), []
        while len(front):
            if stop is not None:
                hit = np.unique(front[stop[front % self.n]] // self.n)
                if len(hit):
                    ended = np.concatenate([ended, hit])
                    front = front[~np.isin(front // self.n, hit)]
            s, v = front // self.n, front % self.n
            row, other = live(s, v)
            new = np.unique(s[row] * self.n + other)
            where = np.minimum(np.searchsorted(seen, new), len(seen) - 1)
            front = new[seen[where] != new]
            # Pairs of searches that have come to their end are put aside, so that only the others' are merged.
            alive = np.zeros(len(search) and int(search.max()) + 1, bool)
            alive[front // self.n] = True
            on = alive[seen // self.n]
            if 2 * np.count_nonzero(on) < len(seen):
                over.append(seen[~on])
                seen = seen[on]
            if len(front):
                seen = np.concatenate([seen, front])
                seen.sort()
        seen = np.sort(np.concatenate([*over, seen]))
        if len(ended):
            seen = seen[~np.isin(seen // self.n, ended)]
        return seen // self.n, seen % self.n, np.unique(ended)

    def backward(self, key: np.ndarray, root: np.ndarray, stop: np.ndarray | None = None, model: str = "ic"):
        """One search for each element: ``key`` is the state of its realization, ``root`` where it starts."""

        def live(s: np.ndarray, v: np.ndarray):
            if model != "lt":
                return self._tossed(self.in_, key[s], v, False)
            row, other, _, place = self._expand(self.in_, v)
            coin = absorb_np(key[s], self.ids[v])
            deg = self.in_[0][v + 1] - self.in_[0][v]
            slot = coin * deg // FULL
            keep = place == slot[row]
            return row[keep], other[keep]

        return self._grow(np.arange(len(root)), root, self._skips(key) if model == "skip" else live, stop)

    def _skips(self, key: np.ndarray):
        """Live in-edges by jumps from one to the next, so that an expansion costs as much as there are live edges.

        All in-edges of a node must have the same probability. The jumps of a node are keyed by it and the realization,
        so that every visit in a realization sees the same edges."""
        at, src, limit = self.in_
        deg = np.diff(at)
        first = limit[np.minimum(at[:-1], max(len(limit) - 1, 0))] if len(limit) else np.zeros(self.n, np.int64)
        if len(limit) and (limit != np.repeat(first, deg)).any():
            raise ValueError("jumps need one probability for all in-edges of a node")
        with np.errstate(divide="ignore"):
            rate = np.log1p(-np.minimum(first / FULL, 1.0))  # minus infinity: every edge is live

        def live(s: np.ndarray, v: np.ndarray):
            state = absorb_np(key[s], self.ids[v])
            rows, places = [], []
            row, place, turn = np.flatnonzero((deg[v] > 0) & (first[v] > 0)), -np.ones(len(v), np.int64), 0
            while len(row):
                u = (absorb_np(state[row], np.full(len(row), turn, np.int64)) + 0.5) / FULL
                jump = np.where(np.isinf(rate[v[row]]), 0.0, np.floor(np.log(u) / np.where(np.isinf(rate[v[row]]), -1.0, rate[v[row]])))
                place[row] += 1 + np.minimum(jump, 1 << 40).astype(np.int64)
                row = row[place[row] < deg[v[row]]]
                rows.append(row)
                places.append(place[row])
                turn += 1
            row = np.concatenate(rows) if rows else np.zeros(0, np.int64)
            return row, src[at[v[row]] + np.concatenate(places)] if len(row) else row

        return live

    def forward(self, i: np.ndarray, seeds: np.ndarray, state: int, model: str = "ic"):
        """(realization, node position) reached from all seeds together."""
        key = absorb_np(np.full(len(i), state, np.int64), i)
        start = self.position(seeds)

        def live(s: np.ndarray, v: np.ndarray):
            if model == "lt":
                row, other, _, _ = self._expand(self.out, v)
                coin = absorb_np(key[s][row], self.ids[other])
                deg = self.in_[0][other + 1] - self.in_[0][other]
                slot = coin * deg // FULL
                # place of the source among the in-neighbours of the target
                at, src, _ = self.in_
                ok = (deg > 0) & (src[np.minimum(at[other] + slot, len(src) - 1)] == v[row])
                return row[ok], other[ok]
            return self._tossed(self.out, key[s], v, True)

        s, v, _ = self._grow(np.repeat(np.arange(len(i)), len(start)), np.tile(start, len(i)), live)
        return i[s], v
