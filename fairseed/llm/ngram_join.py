"""Jaccard similarity self-join of documents on word n-grams by vertical partitioning.

All n-grams have one global order: by hash, but those that more than a few documents hold come last.
A document's set is sorted in that order, and two sets that are similar enough share an n-gram among the
first few of each. Runs of documents with a common early n-gram therefore hold all links:

1. in each run a few centres are compared with all members, which joins most groups of near copies;
2. then all sets of a run whose components still differ are compared, so that no link is lost: pair by pair in
   short runs, in blocks of sets in long ones, where a task counts the overlaps of two blocks at once and only
   gives back links that join components.

A comparison cuts the order into fragments of equal hash ranges: the overlap of two documents is counted
in each fragment on its own, and the partial counts are summed for each pair. Equal sets are one node.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fairseed.llm.common import Scratch, ascii_lower, cut, digest_pair, new_key, shingle_hashes, step_by_step, word_hashes
from fairseed.llm.components import components


@dataclass(frozen=True)
class Rule:
    words: int = 5
    #: similar from num / den on
    num: int = 80
    den: int = 100
    fragments: int = 3
    #: n-grams that more sets hold are common; most of them kept
    often: int = 24
    common: int = 1 << 21
    #: n-grams that a task holds when it counts them, and buckets of hashes they are dealt into
    chunk: int = 1 << 22
    buckets: int = 1024
    #: only the first so many n-grams of a set look for centres; the exhaustive step uses all
    centre_depth: int = 16
    #: runs of more sets than this are not paired up but compared block by block, ``block`` sets against as many
    run_pairs: int = 128
    block: int = 2048
    #: n-grams of a block, on average
    block_ngrams: int = 1 << 22
    #: of the word hashes; a run draws its own
    key: int = 0


def token_set(data: bytes, words: int, key: int) -> np.ndarray:
    """The sorted distinct n-gram hashes of a text after lower-casing A-Z."""
    return np.unique(shingle_hashes(word_hashes(ascii_lower(data), key), words))


def set_hash(s: np.ndarray) -> tuple[int, int]:
    return digest_pair(s.tobytes())


def _bytes(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("_text"))


def _want(n: int, rule: Rule) -> int:
    """The number of early n-grams of a set of ``n``."""
    return n - -(-n * rule.num // rule.den) + 1


def common_ngrams(docs: DataFrame, rule: Rule, scratch: Scratch) -> np.ndarray:
    """Hashes of n-grams that more than ``rule.often`` sets were seen to hold, at most ``rule.common``. Any choice
    gives right results: it only moves these n-grams to the end of the order, so that runs stay short however many documents
    there are. The first n-grams of all sets are counted over all tasks, in buckets of hashes; a histogram of their counts sets the least
    count, so that no more than those kept go to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        seen: set[tuple[int, int]] = set()
        size = 0

        def report() -> pa.RecordBatch:
            # Half as many again as the early ones, since some of them go to the end, and of the others those met often here.
            first = np.unique(np.concatenate([s[: _want(len(s), rule) * 3 // 2 + 4] for s in held]))
            token, count = np.unique(np.concatenate(held), return_counts=True)
            sent = count >= max(6, len(held) // 1024)
            sent[np.searchsorted(token, first)] = True
            token, count = token[sent], count[sent]
            bucket = (token % np.uint64(rule.buckets)).astype(np.int32)
            order = np.argsort(bucket, kind="stable")
            first = np.flatnonzero(np.diff(bucket[order], prepend=-1))
            tokens, counts = (np.split(x[order], first[1:]) for x in (token, np.minimum(count, 255).astype(np.uint8)))
            return pa.RecordBatch.from_arrays([pa.array(bucket[order][first]), pa.array([x.tobytes() for x in tokens], pa.binary()), pa.array([x.tobytes() for x in counts], pa.binary())], names=["bucket", "tokens", "counts"])

        for b in batches:
            for x in b.column(1):
                s = token_set(x.as_py() or b"", rule.words, rule.key)
                key = set_hash(s)
                if len(s) and key not in seen:
                    if len(seen) < 1 << 20:
                        seen.add(key)
                    held.append(s)
                    size += len(s)
                if size >= rule.chunk:
                    yield report()
                    held, size = [], 0
        if held:
            yield report()

    def often(rows: pa.Table) -> pa.Table:
        token, where = np.unique(np.concatenate([np.frombuffer(x.as_buffer(), np.uint64) for x in rows.column("tokens")]), return_inverse=True)
        n = np.bincount(where, np.concatenate([np.frombuffer(x.as_buffer(), np.uint8) for x in rows.column("counts")])).astype(np.int64)
        return pa.table({"token": token[n > rule.often].view(np.int64), "n": n[n > rule.often]})

    counted = scratch.keep(_bytes(docs).mapInArrow(run, "bucket int, tokens binary, counts binary").groupBy("bucket").applyInArrow(often, "token long, n long"))
    grade = F.floor(F.log2("n") * 16).cast("int")
    least, room = 1 << 20, rule.common
    for g, n in sorted(counted.groupBy(grade.alias("g")).count().collect(), reverse=True):
        if n > room:
            break
        least, room = g, room - n
    rows = counted.where(grade >= least).select("token").toArrow().column("token").to_numpy()
    scratch.drop(counted)
    return np.sort(rows.astype(np.int64).view(np.uint64))


def facts_of(docs: DataFrame, rule: Rule) -> DataFrame:
    """(doc_id, n_shingles, _h1, _h2): the size of each set and a hash of 128 bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [token_set(x.as_py() or b"", rule.words, rule.key) for x in b.column(1)]
            h = [set_hash(s) for s in sets]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([x for x, _ in h], pa.int64()), pa.array([x for _, x in h], pa.int64())], names=["doc_id", "n_shingles", "_h1", "_h2"])

    return _bytes(docs).mapInArrow(run, "doc_id long, n_shingles long, _h1 long, _h2 long")


def _among(s: np.ndarray, common: np.ndarray) -> np.ndarray:
    return common[np.minimum(np.searchsorted(common, s), len(common) - 1)] == s if len(common) else np.zeros(len(s), bool)


def early_ngrams(docs: DataFrame, rule: Rule, common: np.ndarray) -> DataFrame:
    """(token, doc_id, n, pos, salt): the early n-grams of every set; a task gives a set only once.

    Runs of common n-grams are long, so they are dealt out by a salt."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        for b in batches:
            cols: list[list[np.ndarray]] = [[], [], [], [], []]
            for doc, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                s = token_set(x.as_py() or b"", rule.words, rule.key)
                key = set_hash(s)
                if doc is None or not len(s) or key in seen:
                    continue
                if len(seen) < 1 << 20:
                    seen.add(key)
                n = len(s)
                want = _want(n, rule)
                # Mostly the first few n-grams are enough; common ones are looked for among all others only if not.
                hot = _among(s[: 2 * want], common)
                if 2 * want - int(hot.sum()) < want or n <= 2 * want:
                    hot = _among(s, common)
                early, late = s[: len(hot)][~hot][:want], s[: len(hot)][hot]
                first = np.concatenate([early, late[: want - len(early)]])
                for c, v in zip(cols, (first.view(np.int64), np.full(want, doc), np.full(want, n), np.arange(want), np.where(np.arange(want) < len(early), 0, 1 + doc % 61)), strict=True):
                    c.append(v)
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.int64)) for c in cols], names=["token", "doc_id", "n", "pos", "salt"])

    rows = _bytes(docs).mapInArrow(run, "token long, doc_id long, n long, pos long, salt long")
    # Two numbers in one: a row is moved once for each early n-gram of the corpus.
    return rows.select("token", "doc_id", F.expr("n * 8589934592 + pos * 64 + salt").alias("meta"))


def _unpacked(t: DataFrame) -> DataFrame:
    return t.withColumns({"n": F.expr("shiftright(meta, 33)"), "pos": F.expr("shiftright(meta, 6) & 134217727"), "salt": F.expr("meta & 63")})


def _near_sizes(a: Column, b: Column, rule: Rule) -> Column:
    return F.least(a, b) * rule.den >= F.greatest(a, b) * rule.num


def _early_length(n: Column, rule: Rule) -> Column:
    return n - F.floor((n * rule.num + (rule.den - 1)) / rule.den) + 1


def _enough(common: Column, na: Column, nb: Column, rule: Rule) -> Column:
    return common * rule.den >= rule.num * (na + nb - common)


def fragments_of(docs: DataFrame, ids: DataFrame, rule: Rule) -> DataFrame:
    """(doc_id, frag, tokens) of the documents whose id is in ``ids(doc_id)``: a row for each fragment, empty ones too."""
    parts = rule.fragments

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shift = np.uint64(32)
        for b in batches:
            doc, frag, tokens = [], [], []
            for d, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                s = token_set(x.as_py() or b"", rule.words, rule.key)
                part = ((s >> shift) * np.uint64(parts)) >> shift
                for f, own in enumerate(np.split(s, np.searchsorted(part, np.arange(1, parts)))):
                    doc.append(d)
                    frag.append(f)
                    tokens.append(own.view(np.int64))
            if doc:
                yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(frag, pa.int32()), pa.array(tokens, pa.list_(pa.int64()))], names=["doc_id", "frag", "tokens"])

    mine = _bytes(docs).join(ids, "doc_id", "left_semi")
    return mine.mapInArrow(run, "doc_id long, frag int, tokens array<long>").dropDuplicates(["doc_id", "frag"])


def _ids(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id"))).distinct()


def verify(pairs: DataFrame, frag: DataFrame, sizes: DataFrame, rule: Rule) -> DataFrame:
    """The pairs (a, b) that are similar: partial overlaps by fragment, summed for each pair."""
    fa, fb = frag.withColumnsRenamed({"doc_id": "a", "tokens": "ta"}), frag.withColumnsRenamed({"doc_id": "b", "tokens": "tb"})
    each = pairs.withColumn("frag", F.explode(F.sequence(F.lit(0), F.lit(rule.fragments - 1))))
    part = each.join(fb, ["b", "frag"]).join(fa, ["a", "frag"]).select("a", "b", F.size(F.array_intersect("ta", "tb")).alias("common"))
    both = part.groupBy("a", "b").agg(F.sum("common").alias("common"))
    na, nb = sizes.select(F.col("doc_id").alias("a"), F.col("n_shingles").alias("na")), sizes.select(F.col("doc_id").alias("b"), F.col("n_shingles").alias("nb"))
    return both.join(na, "a").join(nb, "b").where(_enough(F.col("common"), F.col("na"), F.col("nb"), rule)).select("a", "b")


def overlaps(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """The number of common n-grams of each set of ``a`` with each of ``b``.

    N-grams that many sets share are counted as a product of 0/1 tables, the others one by one; n-grams of one
    side only are dropped first."""
    total = np.zeros((len(a), len(b)), np.float32)
    ta, tb = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (a, b))
    ra, rb = (np.repeat(np.arange(len(x)), [len(s) for s in x]) for x in (a, b))
    both = np.intersect1d(ta, tb)
    if not len(both):
        return total

    def found(t: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        k = np.minimum(np.searchsorted(both, t), len(both) - 1)
        ok = both[k] == t
        order = np.argsort(k[ok], kind="stable")
        return k[ok][order], r[ok][order]

    ka, xa = found(ta, ra)
    kb, xb = found(tb, rb)
    na, nb = np.bincount(ka, minlength=len(both)), np.bincount(kb, minlength=len(both))
    dense = na * nb > 2000
    where = np.cumsum(dense) - 1
    columns = int(dense.sum())
    for lo in range(0, columns, 2048):
        hi = min(columns, lo + 2048)
        left, right = np.zeros((len(a), hi - lo), np.float32), np.zeros((len(b), hi - lo), np.float32)
        for out, k, x in ((left, ka, xa), (right, kb, xb)):
            use = dense[k] & (where[k] >= lo) & (where[k] < hi)
            out[x[use], where[k[use]] - lo] = 1
        total += left @ right.T
    thin = ~dense[ka]
    count, begin = nb[ka[thin]], np.concatenate([[0], np.cumsum(nb)])[ka[thin]]
    row = np.repeat(np.arange(len(count)), count)
    other = begin[row] + np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    np.add.at(total, (xa[thin][row], xb[other]), 1)
    return total


def _joining(x: pd.DataFrame, y: pd.DataFrame, rule: Rule) -> pd.DataFrame:
    """Links between sets of two blocks that join different components, at most one less than there are components.

    Rows are fragments of sets; the partial overlaps of the fragments are summed."""
    x, y = x.sort_values(["frag", "rep"]), y.sort_values(["frag", "rep"])
    common = sum(overlaps(list(x.tokens[x.frag == f]), list(y.tokens[y.frag == f])) for f in range(rule.fragments))
    x, y = x[x.frag == 0], y[y.frag == 0]
    na, nb = x.n.to_numpy()[:, None], y.n.to_numpy()[None, :]
    ok = (common * rule.den >= rule.num * (na + nb - common)) & (x.component.to_numpy()[:, None] != y.component.to_numpy()[None, :])
    i, j = np.nonzero(ok)
    ca, cb = x.component.to_numpy()[i], y.component.to_numpy()[j]
    _, one = np.unique(np.stack([np.minimum(ca, cb), np.maximum(ca, cb)], 1), axis=0, return_index=True) if len(i) else (None, np.zeros(0, int))
    top: dict[int, int] = {}

    def root(c: int) -> int:
        while top.get(c, c) != c:
            top[c] = top.get(top[c], top[c])
            c = top[c]
        return c

    keep = []
    for k in one:
        p, q = root(int(ca[k])), root(int(cb[k]))
        if p != q:
            top[max(p, q)] = min(p, q)
            keep.append(k)
    return pd.DataFrame({"a": x.rep.to_numpy()[i[keep]], "b": y.rep.to_numpy()[j[keep]]}) if keep else pd.DataFrame({"a": np.zeros(0, np.int64), "b": np.zeros(0, np.int64)})


def compare_crowds(long_runs: DataFrame, frag: DataFrame, rule: Rule, scratch: Scratch) -> DataFrame:
    """Links (a, b) that join components among the sets of long runs, given as (token, rep, n, component, head).

    Runs that share a set form a crowd. A set that is similar to one of another component shares num / den of its
    n-grams with it, so of its first fragment it can miss few; in crowds of more than one block, sets that miss more
    in all other components of the crowd leave. What stays falls into crowds again. Their sets are dealt into blocks, and each pair of blocks is one
    task: it holds two blocks, whatever the size of the crowd, and a set moves once for each block of its crowd."""
    heads = long_runs.select(F.col("rep").alias("a"), F.col("head").alias("b"))
    sets = scratch.keep(long_runs.select("rep", "n", "component").distinct().join(components(heads, scratch).withColumnsRenamed({"node": "rep", "component": "crowd"}), "rep"))
    large = sets.groupBy("crowd").agg(F.count("*").alias("_sets")).where(F.col("_sets") > rule.block).select("crowd")
    wide, narrow = sets.join(large, "crowd", "left_semi"), sets.join(large, "crowd", "left_anti")
    first = wide.join(frag.where("frag = 0").select(F.col("doc_id").alias("rep"), "tokens"), "rep")
    grams = first.select("rep", "crowd", "component", F.explode("tokens").alias("gram"))
    shared = grams.groupBy("crowd", "gram").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("crowd", "gram")
    known = grams.join(shared, ["crowd", "gram"], "left_semi").groupBy("rep").agg(F.count("*").alias("known"))
    may_miss = F.floor(F.col("n") * (rule.den - rule.num) / rule.den)
    stay = first.select("rep", "n", "component", F.size("tokens").alias("size")).join(known, "rep", "left").where(F.coalesce("known", F.lit(0)) >= F.col("size") - may_miss).select("rep", "n", "component")
    stay = scratch.keep(stay.unionByName(narrow.select("rep", "n", "component")))
    again = long_runs.join(stay.select("rep"), "rep", "left_semi").select("token", "rep")
    again = again.join(again.groupBy("token").agg(F.min("rep").alias("head")), "token")
    crowd = components(again.select(F.col("rep").alias("a"), F.col("head").alias("b")), scratch).withColumnsRenamed({"node": "rep", "component": "crowd"})
    sets = scratch.keep(stay.join(crowd, "rep"))
    blocks = sets.groupBy("crowd").agg(F.ceil(F.greatest(F.count("*") / rule.block, F.sum("n") / rule.block_ngrams)).cast("int").alias("blocks"), F.count_distinct("component").alias("parts")).where("parts > 1")
    dealt = sets.join(blocks, "crowd").withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    placed = dealt.join(frag.withColumnRenamed("doc_id", "rep"), "rep").withColumn("k", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    placed = placed.select("crowd", F.least("block", "k").alias("i"), F.greatest("block", "k").alias("j"), "block", "rep", "n", "component", "frag", "tokens")

    def meet(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        _, i, j = key
        x = rows[rows.block == i]
        return _joining(x, x if i == j else rows[rows.block == j], rule)

    return placed.groupBy("crowd", "i", "j").applyInPandas(meet, "a long, b long").where("a <> b")


def similar_groups(docs: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """Return doc_id, n_shingles, component_id for every row of ``docs(doc_id, text)``.

    A component is named by its smallest doc_id. A null or empty text, or one without words, has an empty set
    and is linked with nothing; a text with fewer words than an n-gram has one n-gram, all its words. Rows that
    repeat an id belong together; rows without an id only group with equal sets and may have a null component.
    An empty table gives an empty result; other columns are ignored, whatever their names."""
    with Scratch(docs.sparkSession) as scratch, step_by_step(docs.sparkSession):
        rule = replace(rule, key=rule.key or new_key())
        common = common_ngrams(docs, rule, scratch)
        facts = cut(facts_of(docs, rule))
        own = ["_h1", "_h2", "n_shingles"]
        classes = cut(facts.where("n_shingles > 0").groupBy(*own).agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows")))
        of = facts.where("n_shingles > 0 and doc_id is not null").join(classes, own).select("doc_id", "rep").distinct()
        sizes = classes.where("rep is not null").groupBy(F.col("rep").alias("doc_id")).agg(F.max("n_shingles").alias("n_shingles"))
        runs = early_ngrams(docs, rule, common)
        # A run of a common n-gram is dealt out by its salt and stays; of the others those with one set go.
        dealt = F.col("meta").bitwiseAND(63)
        runs_table = runs.withColumn("_docs", F.count("*").over(Window.partitionBy("token", dealt))).where((F.col("_docs") > 1) | (dealt > 0)).drop("_docs")
        runs_table = scratch.keep(runs_table)
        runs = _unpacked(runs_table)

        # Centres: the first and one more member of the documents of a run that have about the same size. Only pairs
        # that meet in several runs are compared here; this step may miss links, the next one may not.
        w = Window.partitionBy("token", "salt", F.floor(F.ln("n") / F.ln(F.lit(rule.den / rule.num))))
        near = runs.where(F.col("pos") < rule.centre_depth).select("doc_id", "n", "salt", "token", F.array(F.min("doc_id").over(w), F.min_by("doc_id", F.xxhash64("doc_id")).over(w)).alias("c"))
        star = near.select(F.col("doc_id").alias("x"), "n", F.explode(F.array_distinct("c")).alias("y")).where("x <> y")
        star = star.groupBy("x", "y").agg(F.count("*").alias("met"), F.max("n").alias("n"))
        star = star.where(F.col("met") * 10 >= 3 * F.least(F.lit(rule.centre_depth), _early_length(F.col("n"), rule))).select("x", "y")
        # Centres of the parts of a dealt-out run meet once more.
        heads = near.where("salt > 0").select("token", F.element_at("c", 1).alias("x")).distinct()
        first = heads.groupBy("token").agg(F.min("x").alias("y"))
        star = star.unionByName(heads.join(first, "token").where("x <> y").select("x", "y").distinct())

        def named(pairs: DataFrame) -> DataFrame:
            """Pairs of rows as pairs of classes of equal sets, each once."""
            ra, rb = of.withColumnsRenamed({"doc_id": "x", "rep": "rx"}), of.withColumnsRenamed({"doc_id": "y", "rep": "ry"})
            out = pairs.join(ra, "x").join(rb, "y").where("rx <> ry").select(F.least("rx", "ry").alias("a"), F.greatest("rx", "ry").alias("b")).distinct()
            s = sizes.withColumnRenamed("n_shingles", "n")
            out = out.join(s.withColumnsRenamed({"doc_id": "a", "n": "na"}), "a").join(s.withColumnsRenamed({"doc_id": "b", "n": "nb"}), "b")
            return out.where(_near_sizes(F.col("na"), F.col("nb"), rule)).select("a", "b")

        tried = scratch.keep(named(star))
        links = scratch.keep(verify(tried, fragments_of(docs, _ids(tried), rule), sizes, rule))
        found = components(links, scratch)

        # Whatever two members of a run are not joined by now is compared, if their common early n-grams leave room
        # for enough common ones: those behind the shorter of the two early parts can't be more than its rest.
        label = of.join(found.withColumnRenamed("node", "rep"), "rep", "left").select("doc_id", "rep", F.coalesce("component", "rep").alias("component"))
        mixed = runs.join(label, "doc_id").select("token", "rep", "n", "component").distinct()
        mixed = scratch.keep(mixed)
        open_ = mixed.groupBy("token").agg(F.min("component").alias("_lo"), F.max("component").alias("_hi"), F.count("*").alias("sets"), F.min("rep").alias("head")).where("_lo <> _hi")
        every = mixed
        mixed = scratch.keep(mixed.join(open_.drop("_lo", "_hi"), "token"))
        scratch.drop(every, runs_table)
        short = mixed.where(F.col("sets") <= rule.run_pairs).drop("sets", "head")
        left, right = short.withColumnsRenamed({"rep": "a", "n": "na", "component": "ca"}), short.withColumnsRenamed({"rep": "b", "n": "nb", "component": "cb"})
        rest = left.join(right, "token").where((F.col("a") < F.col("b")) & (F.col("ca") != F.col("cb")) & _near_sizes(F.col("na"), F.col("nb"), rule))
        rest = rest.groupBy("a", "b", "na", "nb").agg(F.count("*").alias("common"))
        room = F.greatest(F.col("na") - _early_length(F.col("na"), rule), F.col("nb") - _early_length(F.col("nb"), rule))
        rest = rest.where(_enough(F.col("common") + room, F.col("na"), F.col("nb"), rule)).select("a", "b")
        rest = scratch.keep(rest.join(tried, ["a", "b"], "left_anti"))
        long_runs = mixed.where(F.col("sets") > rule.run_pairs)
        ids = _ids(rest).unionByName(long_runs.select(F.col("rep").alias("doc_id"))).distinct()
        frag = scratch.keep(fragments_of(docs, ids, rule))
        more = scratch.keep(verify(rest, frag, sizes, rule))
        crowded = scratch.keep(compare_crowds(long_runs, frag, rule, scratch))
        final = cut(components(links.unionByName(more).unionByName(crowded), scratch))
    out = facts.join(classes.select(*own, "rep"), own, "left").join(final.withColumnRenamed("node", "rep"), "rep", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component", "rep", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """The rows of ``docs`` without all but one row of each group; the smallest doc_id stays, of rows that repeat it all."""
    groups = similar_groups(docs.select("doc_id", "text"), rule)
    drop = groups.where("doc_id <> component_id").select("doc_id").distinct()
    return docs.join(drop, "doc_id", "left_anti")
