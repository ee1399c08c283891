"""The pipeline, stage by stage."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from fairseed.llm.common import shared_dir
from fairseed.llm.quality_rules import apply_rules, train

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    sizes = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, d).checkpoint()
        if name != "packing":
            assert out.columns == docs.columns
            assert out.count() == out.select("doc_id").distinct().count()
            sizes.append(out.count())
        docs = out
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.5 * sizes[0]
    assert {"doc_id", "ids", "sequence_id"} <= set(docs.columns)


def test_run_gives_the_last_stage(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 0 and out.agg({"length": "max"}).first()[0] <= 1024


SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def hard(spark):
    """Good texts without an id, under a repeated id and as copies, beside bad ones."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    good = {r["doc_id"] for r in apply_rules(docs, model).where("kept").collect()}
    a, b, c, e = [r["text"] for r in docs.where("doc_id is not null").orderBy("doc_id").collect() if r["doc_id"] in good][:4]
    rows = [(None, a), (None, a), (None, b), (1, b), (2, c), (2, e), (2, e), (2, e.upper()), (3, "bad"), (3, c), (4, None), (None, None), (None, ""), (5, "bad"), (6, c + " more")]
    extra = spark.createDataFrame([(i, t, "en", f"s{k}", len(t or "")) for k, (i, t) in enumerate(rows)], docs.select("doc_id", "text", "lang", "source", "n_chars").schema)
    return docs.unionByName(extra.select(docs.columns)), model


def rows_of(df):
    return Counter(tuple(r) for r in df.collect())


def test_quality_stage_keeps_each_row_by_its_own_text(spark, hard):
    docs, _ = hard
    model = train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    rows = docs.collect()
    texts = spark.createDataFrame([(k, r["text"]) for k, r in enumerate(rows)], "doc_id long, text string")
    kept = {r["doc_id"] for r in apply_rules(texts, model).where("kept").collect()}
    want = Counter(tuple(r) for k, r in enumerate(rows) if k in kept)
    assert sum(n for r, n in want.items() if r[0] is None) > 0
    assert rows_of(corpus_pipeline.quality_stage(spark, docs, SF)) == want


def test_exact_stage_leaves_one_row_of_each_text(spark, hard):
    docs, _ = hard

    def lower(t):
        return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")

    def order(r):
        return [(v is not None, v) if v is not None else (False,) for v in r]

    groups = {}
    for r in docs.collect():
        groups.setdefault(lower(r["text"]), []).append(r)
    want = Counter()
    for g in groups.values():
        top = max((r["doc_id"] for r in g if r["doc_id"] is not None), default=None)
        want[tuple(min((r for r in g if r["doc_id"] == top), key=order))] += 1
    assert rows_of(corpus_pipeline.exact_stage(spark, docs, SF)) == want


def near_by_force(rows):
    """Ids of documents that go: linked by five-word runs with a similarity of 0.8 or more, not the smallest id."""
    sets = {}
    for i, t in rows:
        w = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").encode().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    top = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                p, q = top[a], top[b]
                top = {k: min(p, q) if v in (p, q) else v for k, v in top.items()}
    return {i for i in sets if top[i] != i}


def test_near_stage_leaves_one_of_each_group(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").withColumn("component", F.lit(1)).withColumn("tokens", F.lit("x"))
    gone = near_by_force([(r["doc_id"], r["text"]) for r in docs.collect()])
    out = corpus_pipeline.near_stage(spark, docs, SF)
    assert gone and out.columns == docs.columns
    assert rows_of(out) == Counter(tuple(r) for r in docs.collect() if r["doc_id"] not in gone)


def test_pii_and_packing_stages_keep_every_row(spark, hard):
    docs, _ = hard
    out = corpus_pipeline.pii_stage(spark, docs, SF)
    assert Counter((r["doc_id"], r["source"], r["text"] is None) for r in out.collect()) == Counter((r["doc_id"], r["source"], r["text"] is None) for r in docs.collect())
    assert all(r["n_chars"] == len(r["text"] or "") for r in out.collect())
    packed = corpus_pipeline.packing_stage(spark, docs, SF).collect()
    assert Counter(r["doc_id"] for r in packed if r["start"] == 0) == Counter(r["doc_id"] for r in docs.select("doc_id").collect())
    assert all(len(r["ids"]) == r["length"] for r in packed)


def test_stages_take_odd_and_empty_tables(spark, odd, empty):
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0, name
        got = stage(spark, odd, SF)
        rows = got.collect()
        if name != "packing":
            assert got.columns == odd.columns, name
        ids = [r["doc_id"] for r in rows]
        if name == "quality_rules":
            assert set(ids) <= {5, 6}
        elif name == "exact_dedup":
            assert sorted(map(str, ids)) == sorted(map(str, [3, 4, 6, 7, None, 8, 9]))
        elif name == "near_duplicates":
            assert sorted(map(str, ids)) == sorted(map(str, [1, 2, 3, 4, 5, 7, 7, None, 8]))
        else:
            assert set(ids) == {r["doc_id"] for r in odd.collect()}


def test_run_leaves_only_the_result(spark):
    def folders():
        conf = spark.sparkContext._jsc.hadoopConfiguration()
        path = spark._jvm.org.apache.hadoop.fs.Path(shared_dir(spark))
        return {str(f.getPath().getName()) for f in path.getFileSystem(conf).listStatus(path) if f.getPath().getName().startswith(("pipeline-", "scratch-"))}

    before = folders()
    corpus_pipeline.run(spark, SF).count()
    assert len(folders() - before) == 1
