"""The relational operators around the methods."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.catalog import sql as S
from fairseed.catalog.lenses import problem_lenses
from fairseed.functions import fair
from fairseed.operators import graphs as G
from fairseed.sources.tables import load


@query(f"SELECT src, dst, round(p_num * 1.0 / p_den, 6)::DOUBLE AS p, CASE WHEN p_den = 1 THEN 'sure' WHEN p_den <= 10 THEN 'strong' ELSE 'weak' END AS kind FROM ({S.weighted(S.CUSTOMERS)})")
def op_project_edge_prob(spark, d):
    kind = F.when(F.col("p_den") == 1, "sure").when(F.col("p_den") <= 10, "strong").otherwise("weak")
    return G.weights(G.customers_pairs(spark, d)).select("src", "dst", F.round(F.col("p_num") / F.col("p_den"), 6).alias("p"), kind.alias("kind"))


@query("SELECT p_partkey AS node_id, p_brand, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type IN (SELECT DISTINCT p_type FROM part ORDER BY p_type LIMIT 2) AND p_brand LIKE 'Brand#1%'")
def op_filter_seed_nodes(spark, d):
    p = load(spark, d, "part")
    two = p.select("p_type").distinct().orderBy("p_type").limit(2)
    return p.where(F.col("p_size").between(10, 20) & F.col("p_brand").like("Brand#1%")).join(F.broadcast(two), "p_type", "left_semi").select(F.col("p_partkey").alias("node_id"), "p_brand", "p_size")


@query("SELECT d.doc_id, l.quality IS NOT DISTINCT FROM l.toxic AS same FROM documents d LEFT JOIN labels l USING (doc_id)")
def op_nullsafe_label(spark, d):
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


@query(f"WITH {S.lens_ctes('parts')} SELECT node_id, sum(alpha_ppm)::BIGINT AS weight FROM members JOIN comms USING (lens_id, comm_id) GROUP BY node_id")
def op_community_weight_join(spark, d):
    lenses = problem_lenses(spark, d, "parts")
    return lenses.members.join(F.broadcast(lenses.comms), ["lens_id", "comm_id"]).groupBy("node_id").agg(F.sum("alpha_ppm").alias("weight"))


@query("SELECT coalesce(d.lang, 'none') AS lang, count(*) FILTER (WHERE l.doc_id IS NULL) AS unlabelled, count(*) FILTER (WHERE d.doc_id IS NULL) AS unknown FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id GROUP BY 1")
def op_members_missing_label(spark, d):
    a, b = load(spark, d, "documents").select("doc_id", "lang"), load(spark, d, "labels").select(F.col("doc_id").alias("l"))
    both = a.join(b, F.col("doc_id") == F.col("l"), "full")
    return both.groupBy(F.coalesce("lang", F.lit("none")).alias("lang")).agg(F.count_if(F.col("l").isNull()).alias("unlabelled"), F.count_if(F.col("doc_id").isNull()).alias("unknown"))


@query(f"SELECT c_custkey AS node_id FROM customer WHERE c_custkey NOT IN (SELECT dst FROM ({S.CUSTOMERS}))")
def op_isolated_customers(spark, d):
    return G.node_table(spark, d, "customers").join(G.customers_pairs(spark, d), F.col("node_id") == F.col("dst"), "left_anti")


_COSINE = "round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / (sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[])) * sqrt(list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[]))), 4)::DOUBLE + 0.0::DOUBLE AS cosine"


@query(f"SELECT a.vec_id AS query, b.vec_id AS vec_id, {_COSINE} FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0")
def op_pairs_cosine(spark, d, blocks: int = 8):
    """The vectors whose id is divisible by 100 against all others. Queries go to every block of vectors, so that a task
    holds one block and the vectors move once."""

    def dot(x, y):
        return F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)

    v = load(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    v = v.select("vec_id", "e", F.sqrt(dot(F.col("e"), F.col("e"))).alias("norm"))
    b = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    a = v.where("vec_id % 100 = 0").select(F.col("vec_id").alias("query"), F.col("e").alias("eq"), F.col("norm").alias("nq"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))).alias("block"))
    return a.join(b, "block").where("query <> vec_id").select("query", "vec_id", (F.round(dot(F.col("eq"), F.col("e")) / (F.col("nq") * F.col("norm")), 4) + F.lit(0.0)).alias("cosine"))  # no negative zero



@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4)::DOUBLE AS norm2, len(embedding)::INTEGER AS dims FROM embeddings")
def op_cosine_zip(spark, d):
    v = load(spark, d, "embeddings")
    return v.select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, t: s + t), 4).alias("norm2"), F.size("embedding").alias("dims"))


@query(f"WITH {S.lens_ctes('customers')} SELECT lens_id::INTEGER AS lens_id, comm_id, level::INTEGER AS level FROM comms JOIN (VALUES (1, 0.0, 0.2), (2, 0.2, 0.5), (3, 0.5, 2.0)) s(level, lo, hi) ON n * 1.0 / ({S.NODES['customers']}) >= lo AND n * 1.0 / ({S.NODES['customers']}) < hi")
def op_size_class_theta(spark, d):
    n = G.node_table(spark, d, "customers").count()
    levels = spark.createDataFrame([(1, 0.0, 0.2), (2, 0.2, 0.5), (3, 0.5, 2.0)], "level int, lo double, hi double")
    share = F.col("n") / F.lit(float(n))
    return problem_lenses(spark, d).comms.join(F.broadcast(levels), (share >= F.col("lo")) & (share < F.col("hi"))).select("lens_id", "comm_id", "level")


@query("SELECT e.event_id, max(p.ts) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts WHERE e.event_type <> 'purchase' GROUP BY e.event_id")
def op_asof_prev_purchase(spark, d):
    """As-of join: a window over the union of both sides, no range join."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", (F.col("event_type") == "purchase").alias("buy"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    strict = F.max(F.when(F.col("buy"), F.col("ts"))).over(Window.partitionBy("user_id").orderBy("rank_").rangeBetween(Window.unboundedPreceding, -1))
    ranked = e.withColumn("rank_", F.dense_rank().over(Window.partitionBy("user_id").orderBy("ts")))
    return ranked.withColumn("last_purchase", strict).where("not buy").select("event_id", "last_purchase")


@query("SELECT user_id, event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev_type FROM events")
def op_event_next_user(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events").select("user_id", "event_id", F.lead("event_id").over(w).alias("next_id"), F.lag("event_type").over(w).alias("prev_type"))


@query("SELECT user_id, n, ntile(5) OVER (ORDER BY n, user_id)::INTEGER AS band, rank() OVER (ORDER BY n DESC)::INTEGER AS place FROM (SELECT user_id, count(*) AS n FROM events GROUP BY user_id)")
def op_activity_band(spark, d):
    """Fifths and places of all users. Only the distinct counts pass through one task, not the users."""
    n = load(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    upto = Window.orderBy("n")
    steps = n.groupBy("n").agg(F.count("*").alias("c")).select("n", "c", F.sum("c").over(upto).alias("upto"), F.sum("c").over(Window.partitionBy()).alias("total"))
    at = (F.col("upto") - F.col("c") + F.row_number().over(Window.partitionBy("n").orderBy("user_id"))).alias("at")
    placed = n.join(F.broadcast(steps), "n").select("user_id", "n", at, F.col("total") - F.col("upto") + 1, "total").toDF("user_id", "n", "at", "place", "total")
    size, more = F.floor(F.col("total") / 5), F.col("total") % 5
    wide = more * (size + 1)
    band = F.when(F.col("at") <= wide, F.floor((F.col("at") - 1) / (size + 1)) + 1).otherwise(more + F.floor((F.col("at") - 1 - wide) / F.greatest(size, F.lit(1))) + 1)
    return placed.select("user_id", "n", band.cast("int").alias("band"), F.col("place").cast("int").alias("place"))


@query("SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY ts RANGE BETWEEN INTERVAL 24 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")
def op_reach_last_24h(spark, d):
    w = Window.partitionBy("event_type").orderBy(F.col("us")).rangeBetween(-24 * 3600 * 1_000_000, 0)
    e = load(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.count("*").over(w).alias("n"))


@query("SELECT hour(ts)::INTEGER // 6 AS band, strftime(ts, '%Y-%m') AS month, count(*) AS n FROM events GROUP BY 1, 2")
def op_hour_band(spark, d):
    return load(spark, d, "events").groupBy(F.floor(F.hour("ts") / 6).cast("int").alias("band"), F.date_format("ts", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))


@query("SELECT json_extract(props, '$.k')::INTEGER AS k, count(*) AS n, round(sum(value), 4)::DOUBLE AS total FROM events GROUP BY 1")
def op_event_props_k(spark, d):
    k = F.from_json("props", "k int")["k"]
    return load(spark, d, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def op_url_host(spark, d):
    return load(spark, d, "pages").groupBy(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).agg(F.count("*").alias("n"))


@query("SELECT user_id FROM events WHERE event_type = 'click' INTERSECT SELECT user_id FROM events WHERE event_type = 'purchase'")
def op_seed_overlap(spark, d):
    e = load(spark, d, "events")
    return e.where("event_type = 'click'").select("user_id").intersect(e.where("event_type = 'purchase'").select("user_id"))


@query(f"SELECT src, dst FROM ({S.CUSTOMERS}) EXCEPT SELECT DISTINCT a.o_custkey, b.o_custkey FROM orders a JOIN orders b ON strftime(a.o_orderdate, '%Y%m%d') = strftime(b.o_orderdate, '%Y%m%d')")
def op_edges_only_in_one_graph(spark, d):
    o = load(spark, d, "orders").select(F.date_format("o_orderdate", "yyyyMMdd").alias("day"), "o_custkey").distinct()
    same_day = o.withColumnRenamed("o_custkey", "src").join(o.withColumnRenamed("o_custkey", "dst"), "day").select("src", "dst")
    return G.customers_pairs(spark, d).subtract(same_day)


_REACH = f"SELECT dst AS node_id, count(*) AS deg FROM ({S.CUSTOMERS}) GROUP BY dst"


@query(f"SELECT n_regionkey, n_nationkey, sum(deg)::BIGINT AS deg, grouping_id(n_regionkey, n_nationkey)::BIGINT AS level FROM ({_REACH}) JOIN customer ON c_custkey = node_id JOIN nation ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def rep_reach_rollup_region_nation(spark, d):
    deg = G.in_degree(G.customers_pairs(spark, d))
    rows = deg.join(load(spark, d, "customer"), F.col("node_id") == F.col("c_custkey")).join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.rollup("n_regionkey", "n_nationkey").agg(F.sum("in_degree").alias("deg"), F.grouping_id().alias("level"))


@query("SELECT p_brand, p_type, count(*) AS n, max(p_retailprice) AS price FROM part GROUP BY CUBE (p_brand, p_type)")
def rep_reach_cube_brand_type(spark, d):
    return load(spark, d, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n"), F.max("p_retailprice").alias("price"))


@query("SELECT c_nationkey, " + ", ".join(f"count(*) FILTER (WHERE c_mktsegment = '{s}') AS {s.lower()}" for s in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")) + " FROM customer GROUP BY c_nationkey")
def rep_pivot_segments(spark, d):
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
    p = load(spark, d, "customer").groupBy("c_nationkey").pivot("c_mktsegment", names).agg(F.count("c_custkey"))
    return p.select("c_nationkey", *[F.coalesce(F.col(n), F.lit(0)).alias(n.lower()) for n in names])


@query("SELECT event_type, median(value) AS mid, max_by(event_id, (value, event_id)) AS top FROM events GROUP BY event_type")
def rep_event_quantiles(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.percentile("value", F.lit(0.5)).alias("mid"), F.max_by("event_id", F.struct("value", "event_id")).alias("top"))


@query()
def op_approx_users(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


def gini(values: pd.Series) -> float:
    x = values.sort_values().to_numpy(float)
    n = len(x)
    return float((2 * (x * range(1, n + 1)).sum() / (n * x.sum()) - (n + 1) / n)) if n and x.sum() else 0.0


@query("SELECT l.c_mktsegment, round((2 * sum(r * x) / (max(m) * sum(x)) - (max(m) + 1) / max(m)), 6)::DOUBLE AS gini FROM (SELECT c_mktsegment, c_acctbal + 1000 AS x, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal) AS r, count(*) OVER (PARTITION BY c_mktsegment)::DOUBLE AS m FROM customer) l GROUP BY 1")
def udf_gini_groups(spark, d):
    """A grouped aggregate in pandas."""
    g = F.pandas_udf(gini, "double")
    return load(spark, d, "customer").groupBy("c_mktsegment").agg(F.round(g(F.col("c_acctbal") + 1000), 6).alias("gini"))


@query("SELECT k::INTEGER AS rank, (k * 7)::BIGINT AS node_id FROM range(1, 6) t(k)")
def udtf_seed_list(spark, d):
    """A table function: a list of seeds as ranked rows."""

    @F.udtf(returnType="rank int, node_id bigint")
    class SeedList:
        def eval(self, seeds: list):
            yield from ((k + 1, v) for k, v in enumerate(seeds))

    spark.udtf.register("seed_list", SeedList)
    return spark.sql("SELECT * FROM seed_list(array(7L, 14L, 21L, 28L, 35L))")


@query(f"WITH {S.lens_ctes('customers')} SELECT lens_id::INTEGER AS lens_id, comm_id, round(alpha_ppm / 1e6 * 2.5, 4)::DOUBLE AS linear, round(pow(n, 1 - alpha_ppm / 1e6) * pow(2.5, alpha_ppm / 1e6), 5)::DOUBLE AS welfare FROM comms")
def sql_fair_value(spark, d):
    fair.register_sql(spark)
    problem_lenses(spark, d).comms.createOrReplaceTempView("fairseed_comms")
    return spark.sql("SELECT lens_id, comm_id, round(fair_value(2.5D, double(n), alpha_ppm / 1e6D, 'linear'), 4) AS linear, round(fair_value(2.5D, double(n), alpha_ppm / 1e6D, 'welfare'), 5) AS welfare FROM fairseed_comms")


@query(f"SELECT id AS key, c AS coin FROM {S.coin_sql('(SELECT id FROM range(0, 1000) t(id))', 'c', '77', ['id'])}")
def sql_coin(spark, d):
    fair.register_sql(spark)
    return spark.sql("SELECT id AS key, rr_coin(77L, id) AS coin FROM range(0, 1000)")


@query(f"WITH {S.lens_ctes('customers')} SELECT round(min(s / r), 6)::DOUBLE AS rho FROM (SELECT lens_id, sum(alpha_ppm / 1e6 * 2.0) AS s, sum(n * alpha_ppm / 1e6) AS r FROM comms GROUP BY lens_id)")
def sql_robust_score(spark, d):
    fair.register_sql(spark)
    problem_lenses(spark, d).comms.createOrReplaceTempView("fairseed_comms")
    return spark.sql("SELECT round(min(s / r), 6) AS rho FROM (SELECT lens_id, sum(fair_value(2.0D, double(n), alpha_ppm / 1e6D, 'linear')) AS s, sum(n * alpha_ppm / 1e6D) AS r FROM fairseed_comms GROUP BY lens_id)")
