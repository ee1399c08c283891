"""Removal of long repeated byte strings by a blockwise suffix sort with a difference cover.

A byte goes if it lies in a string of LENGTH bytes that starts anywhere else too. The suffixes are sorted one
bucket at a time, so that no task holds more than a bucket:

1. A bucket holds the suffixes whose LENGTH bytes are led by the same gram, the least by hash of all grams in
   them. Equal strings are led by equal grams at equal places, so they share a bucket. The suffixes that one
   occurrence of a gram leads follow each other and form a block. Blocks whose whole text occurs twice, by a
   128-bit BLAKE2 digest of it, are ties that need no sort: all their strings repeat.
2. The texts of the blocks that are left are gathered by bucket and sorted. Positions on a difference cover
   get ranks by doubling, and every suffix is compared by the few bytes up to its next cover position, the ranks
   there, and the last bytes of its LENGTH: long common prefixes cost no more than short ones. Neighbours in
   sorted order that agree in all parts are equal byte by byte.
3. Runs of repeated strings go back to their documents, which drop the bytes they cover.

Buckets of common grams are dealt out: a task sends a block at most twice, and what exceeds a sort is split into
chunks whose strings meet by their 128-bit digest in one more exchange.

Beside the bytes that go, ``passages`` tells which documents hold a passage of more than 50 words that another
document holds too, whatever its length in bytes; buckets and blocks are made in the same way, of words.
"""

from __future__ import annotations

import functools
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fairseed.llm.common import Scratch, cut, digest_pair, mix64, new_key, step_by_step, word_bounds, word_hashes

#: Length of a string that counts, and of the gram that leads it.
LENGTH, GRAM = 400, 64
#: The same in words, for passages.
WORDS, WORD_GRAM = 51, 8
#: Most blocks in one sort, and most strings sorted together.
CHUNK, BATCH = 8192, 1 << 20
#: Distinct blocks of a bucket that a task sends to the bucket's own place; more of them are dealt out.
BUSY = 512
#: Short texts are taken together up to so many bytes when words are looked at.
CHUNK_BYTES = 1 << 19
#: Texts are read in pieces of so many bytes, which overlap by LENGTH - 1.
PIECE = 1 << 23


_BASE = 0x9E3779B97F4A7C15
_INV = pow(_BASE, -1, 1 << 64)
_VALUE = np.random.default_rng(20240101).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


class _Powers:
    up = down = np.ones(1, np.uint64)

    @classmethod
    def upto(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            m = max(n, 2 * len(cls.up), 1 << 14)
            with np.errstate(over="ignore"):
                for name, base in (("up", _BASE), ("down", _INV)):
                    p = np.full(m, base, np.uint64)
                    p[0] = 1
                    setattr(cls, name, np.multiply.accumulate(p))
        return cls.up[:n], cls.down[:n]


def gram_keys(data: bytes, gram: int = GRAM) -> np.ndarray:
    """A number for each gram of a text. It orders grams and names buckets; grams that share it do no harm."""
    n = len(data)
    up, down = _Powers.upto(n + 1)
    p = np.zeros(n + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(_VALUE[np.frombuffer(data, np.uint8)] * up[:n], out=p[1:])
        return mix64((p[gram:] - p[: n + 1 - gram]) * down[: n + 1 - gram])


def leads(keys: np.ndarray, w: int) -> np.ndarray:
    """For each run of ``w`` keys the place of the least one, the leftmost of equal ones (by their upper 40 bits)."""
    m = len(keys)
    n = m - w + 1
    key = (keys >> np.uint64(24) << np.uint64(24)) | np.arange(m, dtype=np.uint64)
    rows = np.concatenate([key, np.full(-m % w, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, w)
    right = np.minimum.accumulate(rows[:, ::-1], 1)[:, ::-1].ravel()
    left = np.minimum.accumulate(rows, 1).ravel()
    return (np.minimum(right[:n], left[w - 1 : w - 1 + n]) & np.uint64((1 << 24) - 1)).astype(np.int64)


def blocks(data: bytes, length: int = LENGTH, gram: int = GRAM) -> Iterator[tuple[np.ndarray, ...]]:
    """(start, windows, anchor, gram key, two halves of the block's digest) for each piece of a text.

    Every string of ``length`` bytes is led by the least of the grams in it (by key, then the leftmost), so equal
    strings are led by equal grams at equal places. A block is a run of strings that one gram leads."""
    for at in range(0, max(1, len(data) - length + 1), PIECE):
        part = data[at : at + PIECE + length - 1]
        n = len(part) - length + 1
        if n < 1:
            return
        grams = gram_keys(part, gram)
        anchor = leads(grams, length - gram + 1)
        start = np.flatnonzero(np.diff(anchor, prepend=-1))
        count = np.diff(start, append=n)
        lead = anchor[start]
        h = np.array([digest_pair(part[s : s + c + length - 1]) for s, c in zip(start.tolist(), count.tolist(), strict=True)], np.int64)
        yield start + at, count, lead + at, grams[lead], h[:, 0], h[:, 1]


# ---- the difference cover ----------------------------------------------------------------------
#: Period of the cover: its positions are 0..7 and the multiples of 8, whose differences are all residues of 64.
PERIOD = 64
COVER = np.array([*range(8), *range(8, PERIOD, 8)])
_PLACE = np.full(PERIOD, -1)
_PLACE[COVER] = np.arange(len(COVER))
#: Bytes from each residue to the next cover position, at least 1 and at most 8.
_NEXT = np.array([next(d for d in range(1, 9) if (r + d) % PERIOD in COVER) for r in range(PERIOD)])


def _dense(keys: list[np.ndarray]) -> np.ndarray:
    """Ranks of rows by several keys, the last the most important; equal rows have equal ranks."""
    order = np.lexsort(keys)
    new = np.zeros(len(order), bool)
    for k in keys:
        s = k[order]
        new[1:] |= s[1:] != s[:-1]
    rank = np.empty(len(order), np.int64)
    rank[order] = new.cumsum()
    return rank


def sort_strings(text: np.ndarray, start: np.ndarray, group: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """Ranks of the strings text[start : start + length], equal just for equal strings of one group.

    All strings of a group must start at the same residue of PERIOD, and ``text`` must go on for 2 * PERIOD zero
    bytes behind the last string. ``length`` is at least 7 * PERIOD - 48."""
    n = len(text)
    word = np.zeros(n, np.uint64)
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    for k in range(8):
        word |= padded[k : k + n].astype(np.uint64) << np.uint64(56 - 8 * k)
    # Ranks of the cover: PERIOD bytes by their words, then doubled twice.
    at = (np.arange(0, n - PERIOD, PERIOD)[:, None] + COVER).ravel()
    at = at[at + PERIOD <= n]
    one = _dense([word[at + 8 * k] for k in range(PERIOD // 8 - 1, -1, -1)])
    step = len(COVER)

    def doubled(rank: np.ndarray, blocks_: int) -> np.ndarray:
        later = np.zeros_like(rank)
        later[: len(rank) - blocks_ * step] = rank[blocks_ * step :]
        return _dense([later, rank])

    two = doubled(one, 1)
    four = doubled(two, 2)
    q = start + _NEXT[start % PERIOD]
    i = q // PERIOD * step + _PLACE[q % PERIOD]
    keys, covered = [word[start], four[i]], 4 * PERIOD
    while covered + 2 * PERIOD <= length - 8:
        keys.append(two[i + covered // PERIOD * step])
        covered += 2 * PERIOD
    while covered + 8 < length:
        keys.append(word[np.minimum(q + covered, start + length - 8)])
        covered += 8
    keys.append(word[start + length - 8])
    return _dense([*keys[::-1], group])


# ---- step 1: blocks ----------------------------------------------------------------------------
_SEND = "place long, flag int, akey long, h1 long, h2 long, shape long, doc_id long, th long, start long"
#: Flags of sent rows: an ordinary block, one that surely repeats, one of a busy bucket, a mark of a busy bucket.
PLAIN, SURE, MANY, MARK = range(4)


def _ints(rows: list[np.ndarray]) -> list[pa.Array]:
    return [pa.array(np.asarray(r).view(np.int64) if np.asarray(r).dtype == np.uint64 else np.asarray(r, np.int64)) for r in rows]


def _texts(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text").cast("binary"), F.lit(b""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), text.alias("_text"))


_ALL = (1 << 64) - 1


def _send_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in _SEND.split(", ")]
    block_seen: dict[tuple[int, int], int] = {}
    bucket_seen: dict[int, int] = {}
    for b in batches:
        out: list[list[np.ndarray]] = [[] for _ in range(8)]
        ids = []
        for doc, th, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
            for start, count, lead, akey, h1, h2 in blocks(x.as_py()):
                place, flag = akey.copy(), np.zeros(len(start), np.int64)
                marks = []
                for i, (a, g, h) in enumerate(zip(akey.tolist(), h1.tolist(), h2.tolist(), strict=True)):
                    times = block_seen.get((g, h), 0) + 1
                    block_seen[g, h] = times
                    if times > 2:
                        place[i], flag[i] = (h ^ len(ids) * 0x9E3779B9) & _ALL, SURE
                    elif times == 1:
                        many = bucket_seen.get(a, 0) + 1
                        bucket_seen[a] = many
                        if many > BUSY:
                            place[i], flag[i] = (a ^ g) & _ALL, MANY
                            if many == BUSY + 1:
                                marks.append(i)
                    elif bucket_seen.get(a, 0) > BUSY:
                        place[i], flag[i] = (a ^ g) & _ALL, MANY
                if len(block_seen) > 1 << 20:
                    block_seen, bucket_seen = {}, {}
                shape = count * (1 << 32) + (lead - start)
                rows = [place, flag, akey, h1, h2, shape, np.full(len(start), th, np.int64), start]
                if marks:
                    m = np.array(marks)
                    rows = [np.concatenate([r, {0: akey[m], 1: np.full(len(m), MARK)}.get(k, r[m])]) for k, r in enumerate(rows)]
                for o, r in zip(out, rows, strict=True):
                    o.append(r)
                ids += [doc] * len(rows[0])
        if ids:
            c = _ints([np.concatenate(o) for o in out])
            yield pa.RecordBatch.from_arrays([c[0], c[1].cast(pa.int32()), *c[2:6], pa.array(ids, pa.int64()), *c[6:]], names=names)


_OPEN = "open boolean, twice boolean, crowded boolean, akey long, salt long, shape long, doc_id long, th long, start long"


def _meet_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by akey, h1, h2, shape. Blocks that repeat are settled; of buckets with several different
    blocks one of each goes on (``open``), with a chunk number. Holds one bucket, or a part of a giant one."""
    names = [x.split()[0] for x in _OPEN.split(", ")]
    giant: int | None = None
    order = 0

    def settle(t: pa.Table, crowded_key: int | None, first: int) -> Iterator[pa.RecordBatch]:
        flag = t.column("flag").to_numpy()
        akey, h1, h2, shape, th, start = (t.column(c).to_numpy() for c in ("akey", "h1", "h2", "shape", "th", "start"))
        doc = t.column("doc_id").combine_chunks()
        sure = np.flatnonzero(flag == SURE)
        use = np.flatnonzero((flag == PLAIN) | (flag == MANY))
        marked = np.unique(akey[flag == MARK])
        busy = flag[use] == MANY
        a, k1, k2, sh = akey[use], h1[use], h2[use], shape[use]
        new = np.ones(len(use), bool)
        new[1:] = (a[1:] != a[:-1]) | (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1]) | (sh[1:] != sh[:-1])
        block = new.cumsum() - 1
        size = np.bincount(block) if len(use) else np.zeros(0, np.int64)
        twice = size[block] > 1 if len(use) else np.zeros(0, bool)
        head = np.flatnonzero(new)
        bucket = np.cumsum(np.diff(a[head], prepend=a[head][:1]) != 0) if len(head) else head
        many = np.bincount(bucket) if len(head) else head
        ordinal = np.arange(len(head)) - (np.cumsum(many) - many)[bucket] if len(head) else head
        if crowded_key is not None:
            ordinal = ordinal + np.where(a[head] == crowded_key, first, 0)
        crowd = (many[bucket] > CHUNK) | np.isin(a[head], marked) | busy[head] | ((a[head] == crowded_key) if crowded_key is not None else False) if len(head) else np.zeros(0, bool)
        go = (many[bucket] > 1) | crowd if len(head) else np.zeros(0, bool)
        salt = np.where(busy[head], (1 << 40) + (k1[head] & 1023), ordinal // CHUNK) if len(head) else head
        settled = np.concatenate([sure, use[twice]])
        onward = use[head[go]]
        rows = np.concatenate([settled, onward])
        if len(rows) == 0:
            return
        k = len(settled)
        is_open = np.arange(len(rows)) >= k
        pick = lambda v, rest: pa.array(np.concatenate([np.zeros(k, v.dtype), v[rest]]))
        yield pa.RecordBatch.from_arrays([pa.array(is_open), pick(twice[head], go), pick(crowd, go), *_ints([akey[rows], np.concatenate([np.zeros(k, np.int64), salt[go]]), shape[rows]]), doc.take(pa.array(rows)), *_ints([th[rows], start[rows]])], names=names)

    held: pa.Table | None = None
    for b in batches:
        t = pa.Table.from_batches([b])
        held = t if held is None else pa.concat_tables([held, t])
        key = held.column("akey").to_numpy()
        last = int(np.searchsorted(key, key[-1], "left")) if len(key) else 0
        if last == 0 and len(key) < 1 << 18:
            continue
        if last == 0:  # a giant bucket: settle it in parts, each ending with a whole block
            h = held.column("h1").to_numpy()
            last = int(np.searchsorted(h, h[-1], "left")) or len(h)
            order = order if giant == int(key[0]) else 0
            giant = int(key[0])
            yield from settle(held.slice(0, last), giant, order)
            order += last
        else:
            yield from settle(held.slice(0, last), giant, order)
        held = held.slice(last) if last < len(key) else None
    if held is not None and held.num_rows:
        yield from settle(held, giant, order)


# ---- step 2: buckets ---------------------------------------------------------------------------
_TEXT = "akey long, salt long, twice boolean, crowded boolean, shape long, doc_id long, th long, start long, bytes binary"


def _block_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in _TEXT.split(", ")]
    for b in batches:
        out: list[list] = [[] for _ in names]
        for x, doc, th, found in zip(b.column("_text"), b.column("doc_id").to_pylist(), b.column("th").to_pylist(), b.column("found").to_pylist(), strict=True):
            data = x.as_py()
            for f in found:
                n = (f["shape"] >> 32) + LENGTH - 1
                for o, v in zip(out, (f["akey"], f["salt"], f["twice"], f["crowded"], f["shape"], doc, th, f["start"], data[f["start"] : f["start"] + n]), strict=True):
                    o.append(v)
        if out[0]:
            kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(o, k) for o, k in zip(out, kinds, strict=True)], names=names)


_RUN = "kind int, doc_id long, th long, start long, count long, w1 long, w2 long"


def _sort_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by akey and salt. Kind 0: a run of repeated strings. Kinds 1 and 2, for crowded buckets: a string
    that is still alone in its chunk, and one that is known to repeat but may be met by another chunk."""
    names = [x.split()[0] for x in _RUN.split(", ")]

    def finish(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        bucket, parts, begin, count, offset, at, last, b = [], [], [], [], [], PERIOD, None, -1
        for akey, salt, _, _, shape, _, _, _, data in rows:
            if (akey, salt) != last:
                last, b = (akey, salt), b + 1
            lead = shape & 0xFFFFFFFF
            gap = -(at + lead) % PERIOD  # the leading gram starts at residue 0
            parts += [b"\0" * gap, data]
            begin.append(at + gap)
            at += gap + len(data)
            bucket.append(b)
            count.append(shape >> 32)
            offset.append(lead)
        count_, offset_ = np.array(count), np.array(offset)
        text = np.frombuffer(b"\0" * PERIOD + b"".join(parts) + b"\0" * (3 * PERIOD), np.uint8)
        of = np.repeat(np.arange(len(rows)), count_)
        inner = np.arange(len(of)) - np.repeat(np.cumsum(count_) - count_, count_)
        begin_ = np.array(begin)[of] + inner
        place = offset_[of] - inner  # bytes from the string to its leading gram: the same for equal strings
        rank = sort_strings(text, begin_, np.array(bucket)[of] * 1024 + place)
        twice = np.array([r[2] for r in rows])
        repeats = (np.bincount(rank)[rank] > 1) & ~twice[of]
        edge = np.flatnonzero(np.diff(np.concatenate(([0], (repeats * (of + 1)), [0]))))
        s, e = edge[:-1], edge[1:]
        hit = repeats[s] if len(s) else np.zeros(0, bool)
        s, e = s[hit], e[hit]
        kind, who, start, n = np.zeros(len(s), np.int64), of[s], inner[s], e - s
        w1, w2 = np.zeros(len(s), np.int64), np.zeros(len(s), np.int64)
        crowded = np.array([r[3] for r in rows])[of]
        if crowded.any():
            # One string of each class of a crowded chunk meets the other chunks.
            first = np.zeros(len(of), bool)
            first[np.unique(rank, return_index=True)[1]] = True
            c = np.flatnonzero(crowded & first)
            raw = text.tobytes()
            digest = np.array([digest_pair(raw[x : x + LENGTH]) for x in begin_[c].tolist()], np.int64)
            known = repeats[c] | twice[of[c]]
            kind, who, start, n = np.concatenate([kind, 1 + known]), np.concatenate([who, of[c]]), np.concatenate([start, inner[c]]), np.concatenate([n, np.ones(len(c), np.int64)])
            w1, w2 = np.concatenate([w1, digest[:, 0]]), np.concatenate([w2, digest[:, 1]])
        doc = pa.array([r[5] for r in rows], pa.int64()).take(pa.array(who))
        th, base = np.array([r[6] for r in rows], np.int64), np.array([r[7] for r in rows], np.int64)
        if len(who):
            yield pa.RecordBatch.from_arrays([pa.array(kind.astype(np.int32)), doc, *_ints([th[who], base[who] + start, n, w1, w2])], names=names)

    rows: list[tuple] = []
    size = 0
    for b in batches:
        for r in zip(*[c.to_pylist() for c in b.columns], strict=True):
            if size >= BATCH and r[:2] != rows[-1][:2]:
                yield from finish(rows)
                rows, size = [], 0
            rows.append(r)
            size += r[4] >> 32
    if rows:
        yield from finish(rows)


# ---- passages of words -------------------------------------------------------------------------
#: A text is known by its hash here; equal texts are one.
_LEAD = "akey long, h long, th long"
#: Start of a row that says that its document holds a shared passage.
SHARED = -1


class RunHashes:
    """Hashes of runs of words: those of runs of 2**k words are mixed from two halves, others from such runs."""

    def __init__(self, words: np.ndarray, most: int):
        self.levels = [words]
        while 2 << (len(self.levels) - 1) <= min(most, len(words)):
            half, step = self.levels[-1], 1 << (len(self.levels) - 1)
            with np.errstate(over="ignore"):
                self.levels.append(mix64(half[:-step] * np.uint64(_BASE) + half[step:]))

    def of(self, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        at, out = start.copy(), length.astype(np.uint64)
        for k in range(len(self.levels) - 1, -1, -1):
            has = (length >> k & 1).astype(bool)
            with np.errstate(over="ignore"):
                out[has] = mix64(out[has] * np.uint64(_BASE) + self.levels[k][at[has]])
            at[has] += 1 << k
        return out


def word_blocks(words: np.ndarray, ends: np.ndarray) -> Iterator[tuple[RunHashes, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(hashes, gram key, first word, windows, text) of the runs of windows that one gram leads, piece by piece.

    ``words`` are those of several texts in a row and ``ends`` where each text ends; windows lie within a text."""
    owner = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0))
    for at in range(0, max(1, len(words) - WORDS + 1), PIECE):
        part, own = words[at : at + PIECE + WORDS - 1], owner[at : at + PIECE + WORDS - 1]
        n = len(part) - WORDS + 1
        if n < 1:
            return
        runs = RunHashes(part, 2 * WORDS)
        grams = runs.levels[WORD_GRAM.bit_length() - 1]
        anchor = leads(grams, WORDS - WORD_GRAM + 1)
        window = np.flatnonzero(own[:n] == own[WORDS - 1 :])
        if not len(window):
            continue
        lead = anchor[window]
        new = np.flatnonzero((np.diff(lead, prepend=-1) != 0) | (np.diff(window, prepend=-2) != 1))
        start = window[new]
        yield runs, grams[lead[new]], start, np.diff(new, append=len(window)), own[start]


def _send_leads(batches: Iterator[pa.RecordBatch], key: int) -> Iterator[pa.RecordBatch]:
    """Texts are taken together up to CHUNK_BYTES, so that short ones cost little each."""
    seen: set[int] = set()
    held: list[tuple[int, bytes]] = []
    size = 0

    def report() -> pa.RecordBatch:
        data = b" ".join([x for _, x in held])
        bounds = word_bounds(data)
        ends = np.searchsorted(bounds[0], np.cumsum([len(x) + 1 for _, x in held]) - 1)
        ths = np.array([th for th, _ in held], np.int64)
        long = ths[np.diff(ends, prepend=0) >= WORDS]
        out = [(np.zeros(len(long), np.int64), np.zeros(len(long), np.int64), long)]
        for runs, gram, start, count, text in word_blocks(word_hashes(data, key, bounds), ends):
            out.append((gram.view(np.int64), runs.of(start, count + WORDS - 1).view(np.int64), ths[text]))
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["akey", "h", "th"])

    for b in batches:
        for th, x in zip(b.column(1).to_pylist(), b.column(2), strict=True):
            if th in seen:
                continue
            if len(seen) < 1 << 20:
                seen.add(th)
            held.append((th, x.as_py()))
            size += len(held[-1][1])
            if size >= CHUNK_BYTES:
                yield report()
                held, size = [], 0
    if held:
        yield report()


def _send_windows(batches: Iterator[pa.RecordBatch], key: int) -> Iterator[pa.RecordBatch]:
    """The windows that the grams ``keys`` of a text lead, each with its gram."""
    for b in batches:
        for th, x, keys in zip(b.column("th").to_pylist(), b.column("_text"), b.column("keys"), strict=True):
            wanted = np.sort(keys.values.to_numpy().view(np.uint64))
            words = word_hashes(x.as_py(), key)
            for runs, gram, start, count, _ in word_blocks(words, np.array([len(words)])):
                mine = wanted[np.minimum(np.searchsorted(wanted, gram), len(wanted) - 1)] == gram
                gram, start, count = gram[mine], start[mine], count[mine]
                first = np.repeat(start, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
                rows = np.unique(np.stack([np.repeat(gram, count), runs.of(first, np.full(len(first), WORDS))]), axis=1) if len(first) else np.zeros((2, 0), np.uint64)
                yield pa.RecordBatch.from_arrays(_ints([rows[0], rows[1], np.full(rows.shape[1], th, np.int64)]), names=["akey", "h", "th"])


def passages(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """(doc_id, th) of the documents that hold WORDS words in a row that another document holds too. Words are runs of
    bytes between blanks; rows that agree in id and text are one document.

    Windows are led by their least gram, as strings are. Blocks that two texts share, by gram and hash, settle both;
    windows meet one by one only where a gram leads different blocks and one of their texts is not settled yet."""
    texts, key = _texts(docs), new_key()
    sent = scratch.keep(texts.mapInArrow(functools.partial(_send_leads, key=key), _LEAD))
    long = "akey = 0 and h = 0"  # one row for each text of enough words
    rows = sent.where(f"not ({long})")
    # What joins a large table is a table of its own, so that a common gram's rows can be split.
    shared = scratch.keep(rows.groupBy("akey").agg(F.min("th").alias("lo"), F.max("th").alias("hi")).where("lo <> hi").select("akey"))
    near = scratch.keep(rows.join(shared, "akey", "left_semi"))
    equal = scratch.keep(near.groupBy("akey", "h").agg(F.min("th").alias("lo"), F.max("th").alias("hi")))
    same = scratch.keep(equal.where("lo <> hi").select("akey", "h"))
    sure = scratch.keep(near.join(same, ["akey", "h"], "left_semi").select("th").distinct())
    unlike = scratch.keep(equal.groupBy("akey").agg(F.count("*").alias("n")).where("n > 1").select("akey"))
    met = scratch.keep(near.join(unlike, "akey", "left_semi").join(sure.withColumn("_sure", F.lit(True)), "th", "left").select("akey", "th", "_sure"))
    open_ = scratch.keep(met.where("_sure is null").select("akey").distinct())
    keys = met.join(open_, "akey", "left_semi").groupBy(F.col("th").alias("_th")).agg(F.collect_set("akey").alias("keys"))
    windows = scratch.keep(texts.join(keys, F.col("th") == F.col("_th")).select("th", "_text", "keys").mapInArrow(functools.partial(_send_windows, key=key), _LEAD))
    again = scratch.keep(windows.groupBy("akey", "h").agg(F.min("th").alias("lo"), F.max("th").alias("hi")).where("lo <> hi").select("akey", "h"))
    late = windows.join(again, ["akey", "h"], "left_semi").select("th")
    # Copies of a text that is long enough share all of it.
    owners = texts.select("doc_id", "th").distinct()
    copies = owners.groupBy("th").agg(F.count("*").alias("n")).where("n > 1").select("th").join(sent.where(long).select("th").distinct(), "th", "left_semi")
    out = scratch.keep(owners.join(sure.unionByName(late).unionByName(copies).distinct(), "th", "left_semi").select("doc_id", "th"))
    scratch.drop(sent, shared, near, equal, same, sure, unlike, met, open_, windows, again)
    return out


# ---- step 3: documents -------------------------------------------------------------------------
_OUT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, shares_passage boolean"


def merged(runs: list[tuple[int, int]], length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal byte ranges that runs (first start, number of starts) of repeated strings cover."""
    out: list[tuple[int, int]] = []
    for s, n in sorted(runs):
        e = s + n - 1 + length
        if out and s <= out[-1][1]:
            if e > out[-1][1]:
                out[-1] = (out[-1][0], e)
        else:
            out.append((s, e))
    return out


def _remaining(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    parts, at = [], 0
    for s, e in spans:
        parts.append(data[at:s])
        at = e
    return b"".join([*parts, data[at:]])


def repeated_runs(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """(doc_id, th, start, count): ``count`` strings from byte ``start`` on occur elsewhere too."""
    texts = _texts(docs)
    sent = texts.mapInArrow(_send_blocks, _SEND).repartition("place").sortWithinPartitions("akey", "h1", "h2", "shape")
    met = scratch.keep(sent.mapInArrow(_meet_blocks, _OPEN))
    count = F.shiftright("shape", 32).alias("count")
    settled = met.where("not open").select("doc_id", "th", "start", count)
    found = met.where("open").groupBy(F.col("doc_id").alias("_id"), F.col("th").alias("_th")).agg(F.collect_list(F.struct("akey", "salt", "twice", "crowded", "shape", "start")).alias("found"))
    mine = texts.join(found, _same(), "inner").select("_text", "doc_id", "th", "found")
    ordered = mine.mapInArrow(_block_texts, _TEXT).repartition("akey", "salt").sortWithinPartitions("akey", "salt")
    ran = scratch.keep(ordered.mapInArrow(_sort_buckets, _RUN))
    crowd = ran.where("kind > 0")
    again = crowd.groupBy("w1", "w2").agg(F.count("*").alias("n")).where("n > 1").select("w1", "w2")
    late = crowd.where("kind = 1").join(again, ["w1", "w2"], "left_semi").select("doc_id", "th", "start", "count")
    return settled.unionByName(ran.where("kind = 0").select("doc_id", "th", "start", "count")).unionByName(late)


def _same() -> Column:
    return F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("th") == F.col("_th"))


def _with_runs(docs: DataFrame, words: bool = False) -> DataFrame:
    with Scratch(docs.sparkSession) as scratch, step_by_step(docs.sparkSession):
        found = repeated_runs(docs, scratch)
        if words:
            found = found.unionByName(passages(docs, scratch).withColumns({"start": F.lit(SHARED).cast("long"), "count": F.lit(0).cast("long")}))
        runs = cut(found.groupBy(F.col("doc_id").alias("_id"), F.col("th").alias("_th")).agg(F.collect_list(F.struct("start", "count")).alias("runs")))
    return _texts(docs).join(runs, _same(), "left").select("doc_id", "_text", "runs")


def _spans_of(found: list[dict] | None) -> list[tuple[int, int]]:
    return merged([(r["start"], r["count"]) for r in found or () if r["start"] != SHARED])


def digests(docs: DataFrame) -> DataFrame:
    """Return doc_id, n_bytes, n_removed, n_spans, kept_sha256, shares_passage for every row of ``docs(doc_id, text)``.

    shares_passage tells whether another document holds a passage of more than 50 of its words, also one that is
    shorter than LENGTH and therefore stays.

    Null texts count as empty; texts below LENGTH bytes lose nothing. Rows that repeat an id with the same text
    are repeats of each other; with other texts they are judged each on its own. An empty table gives an empty
    result; other columns are ignored, whatever their names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, gone, spans_, sha, shares = [], [], [], [], []
            for x, found in zip(b.column("_text"), b.column("runs").to_pylist(), strict=True):
                data, spans = x.as_py(), _spans_of(found)
                n.append(len(data))
                gone.append(sum(e - s for s, e in spans))
                spans_.append(len(spans))
                sha.append(hashlib.sha256(_remaining(data, spans)).hexdigest())
                shares.append(any(r["start"] == SHARED for r in found or ()))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *_ints([n, gone, spans_]), pa.array(sha, pa.string()), pa.array(shares, pa.bool_())], names=[x.split()[0] for x in _OUT.split(", ")])

    return _with_runs(docs, words=True).mapInArrow(run, _OUT)


def remove_repeats(docs: DataFrame) -> DataFrame:
    """(doc_id, text) without the repeated bytes. Characters that lose some of their bytes are replaced."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [_remaining(x.as_py(), _spans_of(r)).decode("utf-8", "replace") for x, r in zip(b.column("_text"), b.column("runs").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out, pa.string())], names=["doc_id", "text"])

    return _with_runs(docs).mapInArrow(run, "doc_id long, text string")
