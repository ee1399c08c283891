"""Lens construction."""

from __future__ import annotations

from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.catalog import sql as S
from fairseed.functions.coin import base, coin_sql
from fairseed.operators import graphs as G
from fairseed.operators import lenses as L


def problem_lenses(spark, d, name="customers"):
    nodes = G.node_table(spark, d, name)
    return L.build(L.attributes(spark, d, name), nodes.count())


@query(f"WITH {S.lens_ctes('customers')} SELECT lens_id, comm_id, n FROM comms")
def lens_attribute_sizes(spark, d):
    return problem_lenses(spark, d).comms.select("lens_id", "comm_id", "n")


@query(f"WITH {S.lens_ctes('parts')} SELECT lens_id, comm_id, node_id, slot FROM members")
def lens_attribute_members(spark, d):
    return problem_lenses(spark, d, "parts").members


@query(f"WITH {S.lens_ctes('customers')} SELECT lens_id, comm_id, n, alpha_ppm FROM comms")
def lens_alpha_levels(spark, d):
    return problem_lenses(spark, d).comms


_FLIP = coin_sql("(SELECT * FROM comms WHERE lens_id = 0)", "u", str(base(42, 2)), ["lens_id", "comm_id + 1"])


@query(f"WITH {S.lens_ctes('customers')} SELECT 10::INTEGER AS lens_id, comm_id, n, (CASE WHEN u % 4 < 3 THEN 1000000 - alpha_ppm ELSE alpha_ppm END)::INTEGER AS alpha_ppm FROM {_FLIP}")
def lens_inverse_flags(spark, d):
    return L.inverse(problem_lenses(spark, d), 0, 10).comms


@query(f"WITH m AS ({S.GROUPS['parts']}), k AS (SELECT lens_id, comm_id FROM m WHERE lens_id = 0 GROUP BY 1, 2 HAVING count(*) >= 10) SELECT comm_id, node_id FROM m JOIN k USING (lens_id, comm_id)")
def lens_drop_small(spark, d):
    return L.drop_small(L.attributes(spark, d, "parts")[0]).select("comm_id", "node_id")


@query(f"SELECT (c % 5)::BIGINT AS comm_id, count(*) AS n FROM {coin_sql('(SELECT p_partkey AS node_id FROM part)', 'c', str(base(42, 3)), ['node_id'])} GROUP BY 1")
def lens_random(spark, d):
    return L.random(G.node_table(spark, d, "parts"), 5).groupBy("comm_id").agg(F.count("*").alias("n"))


def _votes(n: int) -> str:
    """Rounds of the vote, unrolled: ``own`` first, then unlabelled nodes take their neighbours' favourite."""
    best = "SELECT node_id, comm_id FROM (SELECT e.src AS node_id, l.comm_id, row_number() OVER (PARTITION BY e.src ORDER BY count(*) DESC, l.comm_id) AS r FROM e JOIN {l} l ON l.node_id = e.dst WHERE e.src NOT IN (SELECT node_id FROM {l}) GROUP BY e.src, l.comm_id) WHERE r = 1"
    parts = []
    for k in range(n):
        parts.append(f"l{k + 1} AS MATERIALIZED (SELECT * FROM l{k} UNION ALL {best.format(l=f'l{k}')})")
    return ", ".join(parts)


@query(
    f"WITH e AS MATERIALIZED (SELECT src, dst FROM ({S.DOCS})), own AS (SELECT DISTINCT doc_id AS node_id, (dense_rank() OVER (ORDER BY quality, toxic) - 1)::BIGINT AS comm_id FROM labels), "
    f"l0 AS (SELECT * FROM own), {_votes(12)} SELECT node_id, comm_id FROM l12 UNION ALL SELECT doc_id, -1 FROM documents WHERE doc_id NOT IN (SELECT node_id FROM l12)"
)
def lens_vote_docs(spark, d):
    from fairseed.sources.tables import load

    own = L.attribute(load(spark, d, "labels").withColumnRenamed("doc_id", "node_id"), "quality", "toxic")
    return L.vote(G.docs_pairs(spark, d), G.node_table(spark, d, "docs"), own, 12).select("node_id", "comm_id")


@query()
def lens_label_propagation(spark, d):
    return L.label_propagation(G.users_pairs(spark, d), G.node_table(spark, d, "users"))


@query()
def lens_leiden(spark, d):
    return L.leiden(G.users_pairs(spark, d), G.node_table(spark, d, "users"))


@query()
def lens_spectral(spark, d):
    return L.spectral(G.users_pairs(spark, d), G.node_table(spark, d, "users"), 3)


@query()
def lens_family_sizes(spark, d):
    nodes = G.node_table(spark, d, "users")
    truth = L.attributes(spark, d, "users")[0]
    fam = L.family(truth, G.users_pairs(spark, d), nodes, 4, nodes.count())
    return fam.comms.groupBy("lens_id").agg(F.count("*").alias("communities"), F.sum("n").alias("members"))


@query()
def lens_quality(spark, d):
    a = L.attributes(spark, d, "customers")
    return L.agreement(a[0], a[1]).select(F.round("rand", 9).alias("rand"), F.round("nmi", 9).alias("nmi"))
