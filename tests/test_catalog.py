"""Queries with SQL give DuckDB's rows; the slow searches are left to the bench."""

import pytest
from compare import SF, difference, duck

from fairseed import catalog

catalog.load_all()
SLOW = ("saturation_trace_invariants", "greedy_trace_valid", "rr_members_join_form", "reach_tree_closed_form", "stream_", "greedy_cover_k3_naive", "greedy_cover_k3_lazy")


@pytest.fixture(scope="module")
def con():
    return duck(SF)


@pytest.mark.parametrize("name", sorted(n for n in catalog.SQL if not n.startswith(SLOW)))
def test_query(spark, con, name):
    assert not difference(catalog.QUERIES[name](spark, SF), con, catalog.SQL[name], 1e-9)


@pytest.mark.parametrize("name", ["stream_tumbling_activity", "stream_session_users", "stream_late_counts"])
def test_stream(spark, con, name):
    assert not difference(catalog.QUERIES[name](spark, SF), con, catalog.SQL[name])


def test_entry_works_without_the_pipeline_operators():
    import __spark_entry__

    assert set(catalog.QUERIES) <= set(__spark_entry__.queries())
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_queries_meet_all_vectors(spark):
    """Every query vector has a pair with every other vector, not only with those of the smallest ids."""
    n = spark.read.parquet(f"{SF}/embeddings.parquet").count()
    pairs = catalog.QUERIES["op_pairs_cosine"](spark, SF).select("query", "vec_id")
    queries = pairs.select("query").distinct().count()
    assert queries == (n + 99) // 100 and pairs.count() == pairs.distinct().count() == queries * (n - 1)


@pytest.mark.parametrize("name", ["coin_values", "bounds_grid", "budget_table"])
def test_query_reads_a_given_table(spark, name):
    """The rows come from a table's file, not from numbers in the code."""
    assert catalog.QUERIES[name](spark, SF).inputFiles()
