"""Sources, graphs and helpers on graphs."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.catalog import sql as S
from fairseed.functions.coin import FULL, base, coin_sql
from fairseed.operators import graphs as G
from fairseed.operators import lenses as L
from fairseed.sources.tables import SCHEMAS, load, read_edges, work_dir, write_edges, write_store


def _source(table: str, key: str) -> None:
    @query(f"SELECT '{table}' AS name, count(*) AS n, sum({key})::BIGINT AS key_sum FROM {table}", f"src_parquet_{table}")
    def read(spark: SparkSession, d: str) -> DataFrame:
        return load(spark, d, table).agg(F.lit(table).alias("name"), F.count("*").alias("n"), F.sum(F.col(key).cast("bigint")).alias("key_sum")).select("name", "n", "key_sum")


for _t in SCHEMAS:
    _source(_t, SCHEMAS[_t].split()[0])


def _edge_query(name: str) -> None:
    @query(S.weighted(S.PAIRS[name]) if name in S.PAIRS else None, f"g_{name}_edges")
    def edges(spark: SparkSession, d: str) -> DataFrame:
        return G.weights(G.PAIRS[name](spark, d))


for _n in G.PAIRS:
    _edge_query(_n)


def _roundtrip(kind: str) -> None:
    @query(S.CUSTOMERS, f"src_edges_{kind}_roundtrip")
    def back(spark: SparkSession, d: str) -> DataFrame:
        path = f"{work_dir(spark)}/edges-{uuid.uuid4().hex}"
        write_edges(G.customers_pairs(spark, d), path, kind)
        return read_edges(spark, path, kind)


for _k in ("csv", "json", "text"):
    _roundtrip(_k)


@query(f"SELECT (dst % 8)::BIGINT AS bucket, count(*) AS n FROM ({S.PARTS}) GROUP BY 1")
def sink_edge_store(spark, d):
    path = f"{work_dir(spark)}/store-{uuid.uuid4().hex}"
    write_store(G.parts_pairs(spark, d).withColumn("bucket", F.col("dst") % 8), path, "bucket")
    return spark.read.parquet(path).groupBy(F.col("bucket").cast("bigint").alias("bucket")).agg(F.count("*").alias("n"))


@query()
def src_planted(spark, d):
    from fairseed.sources.planted import register

    register(spark)
    return spark.read.format("planted").option("exponent", "8").option("seed", "42").load()


@query(f"SELECT dst AS node_id, count(*) AS in_degree FROM ({S.PARTS}) GROUP BY dst")
def graph_in_degree(spark, d):
    return G.in_degree(G.parts_pairs(spark, d))


@query(f"SELECT src AS node_id, count(*) AS out_degree FROM ({S.USERS}) GROUP BY src")
def graph_out_degree(spark, d):
    return G.out_degree(G.users_pairs(spark, d))


@query(f"SELECT deg, count(*) AS n FROM (SELECT count(*) AS deg FROM ({S.CUSTOMERS}) GROUP BY dst) GROUP BY deg")
def graph_degree_histogram(spark, d):
    return G.in_degree(G.customers_pairs(spark, d)).groupBy(F.col("in_degree").alias("deg")).agg(F.count("*").alias("n"))


@query(f"SELECT dst AS node_id, max(p_den)::BIGINT AS in_degree, round(sum(p_num * 1.0 / p_den), 6)::DOUBLE AS total FROM ({S.weighted(S.CUSTOMERS)}) GROUP BY dst")
def weights_in_degree(spark, d):
    e = G.weights(G.customers_pairs(spark, d))
    return e.groupBy(F.col("dst").alias("node_id")).agg(F.max("p_den").alias("in_degree"), F.round(F.sum(F.col("p_num") / F.col("p_den")), 6).alias("total"))


@query(f"SELECT src, dst, 1::BIGINT AS p_num, 10::BIGINT AS p_den FROM ({S.CHAT})")
def weights_constant(spark, d):
    return G.weights(G.chat_pairs(spark, d), "constant").select("src", "dst", "p_num", "p_den")


@query(f"SELECT p_den, count(*) AS n FROM (SELECT (CASE c % 3 WHEN 0 THEN 10 WHEN 1 THEN 100 ELSE 1000 END)::BIGINT AS p_den FROM {coin_sql(f'({S.CUSTOMERS})', 'c', str(base(42, 7)), ['src', 'dst'])}) GROUP BY p_den")
def weights_trivalency(spark, d):
    return G.weights(G.customers_pairs(spark, d), "trivalency").groupBy("p_den").agg(F.count("*").alias("n"))


_TOSSED = coin_sql(coin_sql(f"(SELECT *, 0::BIGINT AS i FROM ({S.weighted(S.CUSTOMERS)}))", "k", str(base(42, 9)), ["i"]), "coin", "k", ["src", "dst"])


@query(f"SELECT src, dst, coin FROM {_TOSSED} WHERE coin * p_den < p_num * {FULL}")
def realization_edges(spark, d):
    return G.realization(G.weights(G.customers_pairs(spark, d)), base(42, 9), 0).select("src", "dst", "coin")


@query(f"SELECT round(sum(CASE WHEN coin * p_den < p_num * {FULL} THEN ln(p_num * 1.0 / p_den) ELSE ln(1 - p_num * 1.0 / p_den) END), 4) AS logprob FROM {_TOSSED} WHERE p_den > 1")
def realization_logprob(spark, d):
    from fairseed.functions.coin import is_live, with_coin

    e = with_coin(G.weights(G.customers_pairs(spark, d)).withColumn("_i", F.lit(0).cast("bigint")), "coin", base(42, 9), ["_i", "src", "dst"])
    kept = e.withColumn("kept", is_live(F.col("coin"), F.col("p_num"), F.col("p_den"))).where("p_den > 1")
    return G.realization_logprob(kept).select(F.round("logprob", 4).alias("logprob"))


@query(f"SELECT src AS node_id, count(*) AS out_degree FROM ({S.PARTS}) GROUP BY src ORDER BY 2 DESC, 1 LIMIT 20")
def select_top_degree(spark, d):
    return G.out_degree(G.parts_pairs(spark, d)).orderBy(F.desc("out_degree"), "node_id").limit(20)


_UNDIRECTED = f"SELECT src, dst FROM ({S.USERS}) UNION SELECT dst, src FROM ({S.USERS})"


@query(_UNDIRECTED)
def g_undirected_union(spark, d):
    return G.symmetrize(G.users_pairs(spark, d))


@query(f"WITH RECURSIVE e AS MATERIALIZED ({_UNDIRECTED}), r AS (SELECT DISTINCT user_id AS node_id, user_id AS root FROM events UNION SELECT e.dst, r.root FROM r JOIN e ON e.src = r.node_id) SELECT node_id, min(root) AS component FROM r GROUP BY node_id")
def cc_users(spark, d):
    return G.connected(G.users_pairs(spark, d), G.node_table(spark, d, "users"))


@query(f"WITH RECURSIVE e AS MATERIALIZED ({S.DOCS}), n AS (SELECT src AS node_id FROM e UNION SELECT dst FROM e), r AS (SELECT node_id, node_id AS root FROM n UNION SELECT e.dst, r.root FROM r JOIN e ON e.src = r.node_id) SELECT node_id, min(root) AS component FROM r GROUP BY node_id")
def cc_docs(spark, d):
    pairs = G.docs_pairs(spark, d)
    return G.connected(pairs, G._nodes_of(pairs))


@query(f"WITH RECURSIVE e AS MATERIALIZED ({S.CUSTOMERS}), hub AS (SELECT src AS node_id FROM e GROUP BY src ORDER BY count(*) DESC, src LIMIT 1), r AS (SELECT node_id, 0 AS hop FROM hub UNION SELECT e.dst, r.hop + 1 FROM r JOIN e ON e.src = r.node_id WHERE r.hop < 2) SELECT node_id, min(hop)::INTEGER AS hop FROM r GROUP BY node_id")
def khop_from_hub(spark, d):
    pairs = G.customers_pairs(spark, d)
    hub = G.out_degree(pairs).orderBy(F.desc("out_degree"), "node_id").limit(1)
    return G.k_hop(pairs, hub, 2)


@query(f"WITH e AS MATERIALIZED ({S.CUSTOMERS}) SELECT count(*) AS triangles FROM e a JOIN e b ON a.dst = b.src AND a.src < a.dst AND a.dst < b.dst JOIN e c ON c.src = b.dst AND c.dst = a.src")
def graph_triangles(spark, d):
    return G.triangles(G.customers_pairs(spark, d))


def _modularity(group: str) -> str:
    return f"SELECT sum(ins * 1.0 / m2 - (deg * 1.0 / m2) * (deg * 1.0 / m2)) FROM (SELECT a.comm_id, count(*) AS deg, count(*) FILTER (WHERE a.comm_id = b.comm_id) AS ins, sum(count(*)) OVER () AS m2 FROM e JOIN ({group}) a ON a.node_id = e.src JOIN ({group}) b ON b.node_id = e.dst GROUP BY a.comm_id)"


@query(f"WITH e AS MATERIALIZED ({S.CUSTOMERS}), m AS MATERIALIZED ({S.GROUPS['customers']}) " + " UNION ALL ".join(f"SELECT {q}::INTEGER AS lens_id, round(({_modularity(f'SELECT comm_id, node_id FROM m WHERE lens_id = {q}')}), 6)::DOUBLE AS modularity" for q in range(3)))
def modularity_attr_lenses(spark, d):
    e, groups = G.customers_pairs(spark, d), L.attributes(spark, d, "customers")
    out = [L.modularity(e, g).select(F.lit(q).cast("int").alias("lens_id"), F.round("modularity", 6).alias("modularity")) for q, g in groups.items()]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query("SELECT conv_id * 100 + turn AS node_id, count(*) OVER (PARTITION BY conv_id) - row_number() OVER (PARTITION BY conv_id ORDER BY turn) + 1 AS reached FROM conversations")
def reach_chat_closed_form(spark, d):
    """All probabilities are 1: a turn reaches itself and the later ones."""
    from fairseed.operators.csr import Csr
    from fairseed.operators.diffusion import ARRAY_EDGES

    csr = Csr.of(G.node_table(spark, d, "chat"), G.weights(G.chat_pairs(spark, d)), ARRAY_EDGES)
    shared = spark.sparkContext.broadcast(csr)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        g = shared.value
        for b in batches:
            v = b.column(0).to_numpy()
            if len(v):
                # A search from each node of its own: forward searches are backward ones with in and out swapped.
                turned = Csr.__new__(Csr)
                turned.__dict__ = {**g.__dict__, "in_": g.out}
                s, _, _ = turned.backward(np.zeros(len(v), np.int64), g.position(v))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.bincount(s, minlength=len(v)))], names=["node_id", "reached"])

    return G.node_table(spark, d, "chat").mapInArrow(run, "node_id long, reached long")


@query(f"WITH RECURSIVE e AS ({S.TREE}), r AS (SELECT r_regionkey::BIGINT AS root, r_regionkey::BIGINT AS node_id FROM region UNION SELECT r.root, e.dst FROM r JOIN e ON e.src = r.node_id) SELECT root, count(*) AS reached FROM r GROUP BY root")
def reach_tree_closed_form(spark, d):
    """A region reaches its whole subtree, by the cascade in rounds."""
    from fairseed.operators.diffusion import cascade

    e = G.weights(G.tree_pairs(spark, d), "constant", 1, 1)
    parts = [cascade(e, spark.createDataFrame([(r,)], "node_id long"), 1).agg(F.count("*").alias("reached")).select(F.lit(r).cast("bigint").alias("root"), "reached") for r in range(5)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out
