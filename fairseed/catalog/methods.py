"""Sampling, estimation, bounds, selection and search."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.catalog import sql as S
from fairseed.catalog.lenses import problem_lenses
from fairseed.functions import bounds as B
from fairseed.functions import fair
from fairseed.functions.coin import FULL, base, coin_sql, with_coin
from fairseed.operators import diffusion as D
from fairseed.operators import graphs as G
from fairseed.operators import rr as R
from fairseed.operators import select as P
from fairseed.sources.tables import cut, load

THETA, STREAM = 12, 5
_RR = f"WITH RECURSIVE {S.rr_ctes('customers', 0, THETA, STREAM)}"
#: Three seeds with the largest out-degree.
_TOP = "top AS (SELECT src AS node_id FROM edges GROUP BY src ORDER BY count(*) DESC, src LIMIT 3)"


def setup(spark, d, name="customers"):
    lenses = problem_lenses(spark, d, name)
    g = G.Graph(G.node_table(spark, d, name), cut(G.weights(G.PAIRS[name](spark, d))))
    lenses.members, lenses.comms = cut(lenses.members), cut(lenses.comms)
    return g, lenses, R.Arrays.of(g, lenses)


def samples(spark, d, anchors=None, stream=STREAM, theta=THETA):
    g, lenses, arrays = setup(spark, d)
    return g, lenses, cut(R.long_form(R.sample_array(spark, arrays, 0, theta, 42, stream, anchors)))


def top3(g):
    return P.degree_seeds(g.edges, 3).select("node_id")


@query(f"SELECT i, (src % 64)::BIGINT AS part, count(*) AS n, min(coin)::BIGINT AS lo, max(coin)::BIGINT AS hi, sum(coin)::BIGINT AS total FROM {coin_sql('(SELECT l_linenumber AS i, l_orderkey AS src, l_partkey AS dst FROM lineitem)', 'coin', '77', ['i', 'src', 'dst'])} GROUP BY ALL")
def coin_values(spark, d):
    """Coins of all order lines, summed up by line number and 64 classes of orders."""
    rows = load(spark, d, "lineitem").select(F.col("l_linenumber").alias("i"), F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"))
    tossed = with_coin(rows, "coin", 77, ["i", "src", "dst"]).groupBy("i", (F.col("src") % 64).alias("part"))
    return tossed.agg(F.count("*").alias("n"), F.min("coin").alias("lo"), F.max("coin").alias("hi"), F.sum("coin").alias("total"))


@query(f"{_RR} SELECT i, lens_id::INTEGER AS lens_id, comm_id, node_id FROM roots")
def rr_roots(spark, d):
    return R.roots(spark, problem_lenses(spark, d), 0, THETA, 42, STREAM)


@query(f"{_RR} SELECT i, lens_id::INTEGER AS lens_id, comm_id, node_id FROM rr")
def rr_members(spark, d):
    return samples(spark, d)[2].select("i", "lens_id", "comm_id", "node_id")


@query(f"WITH RECURSIVE {S.rr_ctes('customers', 0, 4, STREAM)} SELECT i, lens_id::INTEGER AS lens_id, comm_id, node_id FROM rr")
def rr_members_join_form(spark, d):
    g, lenses, _ = setup(spark, d)
    return R.sample_join(spark, g, lenses, 0, 4, 42, STREAM).select("i", "lens_id", "comm_id", "node_id")


@query(f"{_RR}, {_TOP} SELECT i, lens_id::INTEGER AS lens_id, comm_id, count(*) FILTER (WHERE node_id IN (SELECT node_id FROM top)) > 0 AS hit_anchor FROM rr GROUP BY ALL")
def rr_anchor_flags(spark, d):
    g, lenses, arrays = setup(spark, d)
    anchors = [r["node_id"] for r in top3(g).collect()]
    return R.sample_array(spark, arrays, 0, THETA, 42, STREAM, anchors).select("i", "lens_id", "comm_id", "hit_anchor")


@query(f"{_RR} SELECT lens_id::INTEGER AS lens_id, count(*) AS sets, sum(n)::BIGINT AS nodes, max(n)::BIGINT AS largest FROM (SELECT lens_id, i, comm_id, count(*) AS n FROM rr GROUP BY ALL) GROUP BY lens_id")
def rr_size_stats(spark, d):
    n = samples(spark, d)[2].groupBy("lens_id", "i", "comm_id").agg(F.count("*").alias("n"))
    return n.groupBy("lens_id").agg(F.count("*").alias("sets"), F.sum("n").alias("nodes"), F.max("n").alias("largest"))


@query(f"{_RR} SELECT i, lens_id::INTEGER AS lens_id, comm_id, list(node_id ORDER BY node_id)::VARCHAR AS nodes FROM rr GROUP BY ALL")
def op_rr_compact(spark, d):
    _, _, arrays = setup(spark, d)
    c = R.sample_array(spark, arrays, 0, THETA, 42, STREAM)
    return c.select("i", "lens_id", "comm_id", F.concat(F.lit("["), F.array_join("nodes", ", "), F.lit("]")).alias("nodes"))


@query(f"{_RR} SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90, max(n)::BIGINT AS top FROM (SELECT count(*) AS n FROM rr GROUP BY i, lens_id, comm_id)")
def rep_rr_size_quantiles(spark, d):
    n = samples(spark, d)[2].groupBy("lens_id", "i", "comm_id").agg(F.count("*").alias("n"))
    return n.agg(F.percentile("n", F.lit(0.5)).alias("p50"), F.percentile("n", F.lit(0.9)).alias("p90"), F.max("n").alias("top"))


@query()
def rr_shared_realization(spark, d):
    """One realization for all lenses of a sample instead of one for each."""
    _, _, arrays = setup(spark, d)
    return R.long_form(R.sample_array(spark, arrays, 0, THETA, 42, STREAM, share="all")).groupBy("lens_id").agg(F.count("*").alias("nodes"))


@query()
def rr_linear_threshold(spark, d):
    _, _, arrays = setup(spark, d)
    return R.long_form(R.sample_array(spark, arrays, 0, THETA, 42, STREAM, model="lt")).groupBy("lens_id").agg(F.count("*").alias("nodes"))


@query()
def rr_plain(spark, d):
    g, _, _ = setup(spark, d)
    arrays = R.Arrays.of(g, R.plain_lens(g.nodes))
    return R.long_form(R.sample_array(spark, arrays, 0, 200, 42, 6)).groupBy("i").agg(F.count("*").alias("n"))


@query()
def rr_skip(spark, d):
    """Live in-edges by jumps instead of a coin for each edge; other coins, the same distribution."""
    _, _, arrays = setup(spark, d)
    return R.long_form(R.sample_array(spark, arrays, 0, 64, 42, STREAM, model="skip")).groupBy("lens_id").agg(F.count("*").alias("nodes"))


@query()
def rr_weighted_roots(spark, d):
    """One set for each sample and lens from a community drawn by weight: values of the three hubs."""
    g, _, arrays = setup(spark, d)
    return R.estimate_weighted(spark, arrays, [r["node_id"] for r in top3(g).collect()], 0, 512, 42, 9)


@query()
def truncation_bias(spark, d):
    """The estimated surrogate is low on average, less so with more groups: mean over streams against many samples."""
    g, _, arrays = setup(spark, d)
    refs = np.array([arrays.width()[q] / 10 for q in arrays.lens_ids])
    seeds = [r["node_id"] for r in top3(g).collect()]

    def sigma(lo, hi, stream):
        return P.ArraySets.gather(arrays, [R.sample_array(spark, arrays, lo, hi, 42, stream)], hi - lo).value(seeds)

    many = sigma(0, 4096, 70) / refs
    c = float(np.median(many))
    rows = []
    for theta in (4, 16, 64):
        got = [np.minimum(sigma(k * theta, (k + 1) * theta, 71) / refs, c).sum() for k in range(24)]
        rows.append((theta, float(np.mean(got)), float(np.minimum(many, c).sum())))
    return spark.createDataFrame(rows, "theta int, mean double, truth double").withColumn("bias", F.col("mean") - F.col("truth"))


@query()
def budget_floors(spark, d):
    """Floors of lens values and of the surrogate, and the caps that follow from them."""
    from fairseed.plans.search import floors

    p, _, _ = _solved(spark, d)
    rows = []
    for c in (0.25, 0.5, 0.9):
        low = floors(p, _settings(), c)
        sp = B.split(len(p.lenses), 0.1, 0.05, low.h_min)
        rows.append((c, *map(float, (low.sigma_min, low.sigma_max, low.h_min)), B.theta_anchor(p.n, 3, len(p.lenses), sp.e1, sp.d1, low.sigma_max, low.sigma_min), B.theta_completion(p.n, 0, 16, 3, len(p.lenses), sp.e1, sp.d2, low.sigma_max, low.sigma_min)))
    return spark.createDataFrame(rows, "c double, sigma_min double, sigma_max double, h_min double, anchor_cap double, completion_cap double")


@query("SELECT * FROM (VALUES (0::INTEGER, 0::BIGINT, 2.675::DOUBLE), (1::INTEGER, 0::BIGINT, 0.8625::DOUBLE)) t(lens_id, node_id, value)")
def reference_exact_loop(spark, d):
    """The best single seed of two lenses on the hand-made graph, by all live-edge subsets. Lens 0 counts all nodes with
    weight 1 and node 1 a tenth more; lens 1 has half a weight on nodes 0 and 1."""
    from fairseed.plans.search import reference_exact

    best = reference_exact(spark, LOOP5, [0, 1, 2, 3], {0: {0: 1.0, 1: 1.1, 2: 1.0, 3: 1.0}, 1: {0: 0.5, 1: 0.5, 2: 0.1, 3: 0.1}}, 1)
    return spark.createDataFrame([(q, int(s[0]), round(v, 9)) for q, (s, v) in best.items()], "lens_id int, node_id bigint, value double")


_HITS = "hits AS (SELECT lens_id, comm_id, count(DISTINCT i) AS hits FROM rr WHERE node_id IN (SELECT node_id FROM top) GROUP BY ALL)"
_F = f"f AS (SELECT c.lens_id, c.comm_id, c.n, c.alpha_ppm, coalesce(h.hits, 0) AS hits, c.alpha_ppm * c.n * coalesce(h.hits, 0) / (1e6 * {THETA}) AS f FROM comms c LEFT JOIN hits h USING (lens_id, comm_id))"
_EST = f"{_RR}, {_TOP}, {_HITS}, {_F}"


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, comm_id, hits FROM hits")
def est_hits_per_community(spark, d):
    g, _, rows = samples(spark, d)
    return R.hits(rows, top3(g))


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, comm_id, round(f, 6)::DOUBLE AS f FROM f")
def est_linear(spark, d):
    g, lenses, rows = samples(spark, d)
    return R.estimate_linear(R.hits(rows, top3(g)), lenses.comms, THETA).withColumn("f", F.round("f", 6))


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, round(sum(f) * {THETA}, 5)::DOUBLE AS coverage FROM f GROUP BY lens_id")
def est_coverage(spark, d):
    g, lenses, rows = samples(spark, d)
    return R.estimate_linear(R.hits(rows, top3(g)), lenses.comms, THETA).groupBy("lens_id").agg(F.round(F.sum("f") * THETA, 5).alias("coverage"))


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, comm_id, round(CASE WHEN hits = 0 THEN 0 ELSE n * pow(hits / {THETA}.0, alpha_ppm / 1e6) END, 5)::DOUBLE AS f FROM f")
def est_welfare_plugin(spark, d):
    g, lenses, rows = samples(spark, d)
    return R.estimate_welfare(R.hits(rows, top3(g)), lenses.comms, THETA).withColumn("f", F.round("f", 5))


def _series(misses: str) -> str:
    total, p, b = [], "1.0", "a"
    for t in range(1, THETA + 1):
        p = f"{p} * greatest({misses} - {t} + 1, 0) / ({THETA} - {t} + 1)"
        total.append(f"({b}) * ({p})")
        b = f"{b} * ({t} - a) / {t + 1}"
    return " + ".join(total)


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, comm_id, round(n * (({_series(f'{THETA}.0')}) - ({_series(f'({THETA}.0 - hits)')})), 5)::DOUBLE AS f FROM (SELECT *, alpha_ppm / 1e6 AS a FROM f)")
def est_welfare_series(spark, d):
    g, lenses, rows = samples(spark, d)
    return R.estimate_welfare(R.hits(rows, top3(g)), lenses.comms, THETA, "series").withColumn("f", F.round("f", 5))


@query(f"{_EST} SELECT lens_id::INTEGER AS lens_id, round(sum(f), 3)::DOUBLE AS sigma FROM f GROUP BY lens_id")
def fair_sigma_seedset(spark, d):
    g, lenses, rows = samples(spark, d)
    x = R.hits(rows, top3(g)).join(lenses.comms, ["lens_id", "comm_id"]).select("lens_id", "comm_id", (F.col("n") * F.col("hits") / F.lit(float(THETA))).alias("x"))
    return fair.sigma(x, lenses.comms).withColumn("sigma", F.round("sigma", 3))


#: References of these queries: a tenth of a lens's largest value.
_REF = "refs AS (SELECT lens_id, sum(n * alpha_ppm) / 1e7 AS ref FROM comms GROUP BY lens_id), ratios AS (SELECT lens_id, sum(f) / any_value(ref) AS ratio FROM f JOIN refs USING (lens_id) GROUP BY lens_id)"


def _scores(spark, d):
    g, lenses, rows = samples(spark, d)
    f = R.estimate_linear(R.hits(rows, top3(g)), lenses.comms, THETA)
    refs = lenses.comms.groupBy("lens_id").agg((F.sum(F.col("n") * F.col("alpha_ppm")) / 1e7).alias("ref"))
    return g, lenses, rows, f, refs, f.groupBy("lens_id").agg(F.sum("f").alias("sigma")).join(refs, "lens_id")


@query(f"{_EST}, {_REF} SELECT round(min(ratio), 6)::DOUBLE AS rho, arg_min(lens_id, ratio)::INTEGER AS worst_lens FROM ratios")
def robust_rho_seedset(spark, d):
    return fair.rho(_scores(spark, d)[5]).withColumn("rho", F.round("rho", 6))


@query(f"{_EST}, {_REF} SELECT round(sum(least(ratio, 0.05)), 6)::DOUBLE AS h FROM ratios")
def surrogate_h_seedset(spark, d):
    return fair.surrogate(_scores(spark, d)[5], 0.05).withColumn("h", F.round("h", 6))


@query(f"{_EST}, {_REF} SELECT round(sum(least(ratio, 0.2)), 6)::DOUBLE AS h FROM ratios")
def est_surrogate(spark, d):
    _, _, _, f, refs, _ = _scores(spark, d)
    return R.estimate_surrogate(f, refs, 0.2).withColumn("h", F.round("h", 6))


@query(f"{_EST} SELECT round(sum(n * hits / {THETA}.0), 5)::DOUBLE AS flat, round(sum(f), 5)::DOUBLE AS alpha FROM f")
def mean_objective_seedset(spark, d):
    g, lenses, rows = samples(spark, d)
    x = R.hits(rows, top3(g)).join(lenses.comms, ["lens_id", "comm_id"]).select("lens_id", "comm_id", (F.col("n") * F.col("hits") / F.lit(float(THETA))).alias("x"))
    flat, alpha = fair.mean_objective(x, lenses.comms, "flat"), fair.mean_objective(x, lenses.comms, "alpha")
    return flat.select(F.round("mean", 5).alias("flat")).join(alpha.select(F.round("mean", 5).alias("alpha")))


_GAIN = "gain AS (SELECT r.node_id, r.lens_id, sum(c.alpha_ppm::BIGINT * c.n)::BIGINT AS gain FROM rr r JOIN comms c USING (lens_id, comm_id) GROUP BY ALL)"


@query(f"{_RR}, {_GAIN} SELECT node_id, lens_id::INTEGER AS lens_id, gain FROM gain")
def gain_first_step(spark, d):
    _, lenses, rows = samples(spark, d)
    return P.gains(rows, lenses.comms)


@query(f"{_RR}, {_GAIN} SELECT lens_id::INTEGER AS lens_id, node_id, gain, r::INTEGER AS r FROM (SELECT *, row_number() OVER (PARTITION BY lens_id ORDER BY gain DESC, node_id) AS r FROM gain) WHERE r <= 5")
def op_topk_gain_per_lens(spark, d):
    _, lenses, rows = samples(spark, d)
    w = Window.partitionBy("lens_id").orderBy(F.desc("gain"), "node_id")
    return P.gains(rows, lenses.comms).withColumn("r", F.row_number().over(w)).where("r <= 5").select("lens_id", "node_id", "gain", "r")


@query(f"{_RR}, {_TOP}, open AS (SELECT DISTINCT i, lens_id, comm_id FROM rr EXCEPT SELECT i, lens_id, comm_id FROM rr WHERE node_id IN (SELECT node_id FROM top)) SELECT lens_id::INTEGER AS lens_id, count(*) AS uncovered FROM open GROUP BY lens_id")
def op_uncovered_sets(spark, d):
    g, _, rows = samples(spark, d)
    return rows.join(P.covered(rows, top3(g)), P.KEY, "left_anti").select(*P.KEY).distinct().groupBy("lens_id").agg(F.count("*").alias("uncovered"))


_SEEDS = "seeds AS (SELECT node_id, row_number() OVER (ORDER BY n DESC, node_id) AS rank FROM (SELECT src AS node_id, count(*) AS n FROM edges GROUP BY src ORDER BY 2 DESC, 1 LIMIT 3))"
_FIRST = "dated AS (SELECT r.*, c.alpha_ppm::BIGINT * c.n AS w, coalesce(f.first, 4) AS first FROM rr r JOIN comms c USING (lens_id, comm_id) LEFT JOIN (SELECT i, lens_id, comm_id, min(rank) AS first FROM rr JOIN seeds USING (node_id) GROUP BY ALL) f USING (i, lens_id, comm_id))"


def _ranked(g):
    return P.degree_seeds(g.edges, 3).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("d"), "node_id"))).select("rank", "node_id")


@query(
    f"{_RR}, {_SEEDS}, {_FIRST}, a AS (SELECT unnest([0, 1, 2, 3]) AS a), cov AS (SELECT lens_id, a, sum(w) AS cov FROM (SELECT DISTINCT i, lens_id, comm_id, w, first FROM dated), a WHERE first <= a GROUP BY ALL), "
    "marg AS (SELECT lens_id, a, node_id, sum(w) AS m FROM dated, a WHERE first > a GROUP BY ALL), top AS (SELECT lens_id, a, sum(m) AS top FROM (SELECT *, row_number() OVER (PARTITION BY lens_id, a ORDER BY m DESC, node_id) AS r FROM marg) WHERE r <= 3 GROUP BY ALL) "
    "SELECT g.lens_id::INTEGER AS lens_id, min(coalesce(cov, 0) + coalesce(top, 0))::BIGINT AS lam_up FROM (SELECT lens_id, a FROM (SELECT DISTINCT lens_id FROM comms), a) g LEFT JOIN cov USING (lens_id, a) LEFT JOIN top USING (lens_id, a) GROUP BY g.lens_id"
)
def prefix_upper_first(spark, d):
    g, lenses, rows = samples(spark, d)
    return P.prefix_upper(rows, lenses.comms, _ranked(g), 3)


@query(f"{_RR}, {_SEEDS}, {_FIRST} SELECT first::INTEGER AS first, sum(sets) OVER (ORDER BY first)::BIGINT AS upto FROM (SELECT first, count(DISTINCT (i, lens_id, comm_id)) AS sets FROM dated WHERE first <= 3 GROUP BY first)")
def op_prefix_coverage(spark, d):
    g, _, rows = samples(spark, d)
    first = rows.join(F.broadcast(_ranked(g)), "node_id").groupBy(*P.KEY).agg(F.min("rank").alias("first"))
    return first.groupBy("first").agg(F.count("*").alias("sets")).select("first", F.sum("sets").over(Window.orderBy("first")).alias("upto"))


_LOW = "greatest(0, pow(greatest(sqrt(lam + 2 * a / 9) - sqrt(a / 2), 0), 2) - a / 18) / theta"
_HIGH = "pow(sqrt(lam + a / 2) + sqrt(a / 2), 2) / theta"


@query(
    f"SELECT priority, status, lam, theta, delta, round({_LOW}, 6)::DOUBLE AS lo, round({_HIGH}, 6)::DOUBLE AS hi FROM (SELECT *, ln(1 / delta) AS a FROM "
    "(SELECT o_orderpriority AS priority, o_orderstatus AS status, count(*)::DOUBLE AS lam, (sum(count(*)) OVER (PARTITION BY o_orderpriority))::DOUBLE AS theta FROM orders GROUP BY o_orderpriority, o_orderstatus), (SELECT unnest([0.05, 0.01, 0.001]::DOUBLE[]) AS delta))"
)
def bounds_grid(spark, d):
    """Bounds of the share of each order status among the orders of a priority, at three error rates."""
    g = load(spark, d, "orders").groupBy(F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status")).agg(F.count("*").cast("double").alias("lam"))
    g = g.withColumn("theta", F.sum("lam").over(Window.partitionBy("priority"))).withColumn("delta", F.explode(F.array(F.lit(0.05), F.lit(0.01), F.lit(0.001))))
    return g.select("*", F.round(B.lower_column(F.col("lam"), F.col("theta"), F.col("delta")), 6).alias("lo"), F.round(B.upper_column(F.col("lam"), F.col("theta"), F.col("delta")), 6).alias("hi"))


_WIDE = "wide AS (SELECT lens_id, sum(n * alpha_ppm) / 1e6 AS w FROM comms GROUP BY lens_id), lens AS (SELECT lens_id, sum(f) AS sigma FROM f GROUP BY lens_id)"
_BOUND = f"b AS (SELECT lens_id, w, sigma * {THETA} / w AS lam, {THETA} AS theta, ln(20.0) AS a FROM lens JOIN wide USING (lens_id))"


def _bounds(spark, d):
    _, lenses, _, _, refs, s = _scores(spark, d)
    w = lenses.comms.groupBy("lens_id").agg((F.sum(F.col("n") * F.col("alpha_ppm")) / 1e6).alias("w"))
    b = s.join(w, "lens_id")
    lam, t, de = F.col("sigma") * THETA / F.col("w"), F.lit(float(THETA)), F.lit(0.05)
    return b.select("lens_id", "ref", (B.lower_column(lam, t, de) * F.col("w")).alias("lo"), (B.upper_column(lam, t, de) * F.col("w")).alias("hi"))


@query(f"{_EST}, {_WIDE}, {_BOUND} SELECT lens_id::INTEGER AS lens_id, round(w * {_LOW}, 5)::DOUBLE AS lo, round(w * {_HIGH}, 5)::DOUBLE AS hi FROM b")
def bounds_lower_upper(spark, d):
    return _bounds(spark, d).select("lens_id", F.round("lo", 5).alias("lo"), F.round("hi", 5).alias("hi"))


@query(f"{_EST}, {_REF}, {_WIDE}, {_BOUND} SELECT round(sum(least(w * {_LOW} / ref, 0.9)), 5)::DOUBLE AS h_lo, round(sum(least(w * {_HIGH} / ref, 0.9)), 5)::DOUBLE AS h_hi FROM b JOIN refs USING (lens_id)")
def h_bounds(spark, d):
    b = _bounds(spark, d)
    return b.agg(F.round(F.sum(F.least(F.col("lo") / F.col("ref"), F.lit(0.9))), 5).alias("h_lo"), F.round(F.sum(F.least(F.col("hi") / F.col("ref"), F.lit(0.9))), 5).alias("h_hi"))


@query("SELECT k, eps, l, ceil(k * ln(6 * l / eps))::INTEGER AS size, greatest(1, ceil(ln(eps) / ln(5.0 / 6)))::INTEGER AS rounds FROM (SELECT DISTINCT floor(l_quantity)::INTEGER AS k, l_discount AS eps, l_linenumber AS l FROM lineitem WHERE l_discount > 0)")
def budget_table(spark, d):
    """Budgets and rounds for all quantities, discounts and line numbers that order lines have, as k, eps and number of lenses."""
    rows = load(spark, d, "lineitem").where("l_discount > 0").select(F.floor("l_quantity").cast("int").alias("k"), F.col("l_discount").alias("eps"), F.col("l_linenumber").alias("l")).distinct()
    size, rounds = F.udf(lambda k, n, e: B.saturated(k, n, e), "int"), F.udf(lambda e: B.rounds(e), "int")
    return rows.select("k", "eps", "l", size("k", "l", "eps").alias("size"), rounds("eps").alias("rounds"))


@query("SELECT n::BIGINT AS n, k::INTEGER AS k, round(ln_c, 6)::DOUBLE AS log_choose, round(2 * pow(sqrt(2 * a) + sqrt((ln_c + a) * (2 + 2 * 0.01 / 3) * 3), 2) / (0.01 * 0.01 * 5) / 1e6, 4)::DOUBLE AS anchor_millions FROM (SELECT n, k, ln(6 * 3 / 0.01) AS a, (SELECT sum(ln((n - t)::DOUBLE) - ln((t + 1)::DOUBLE)) FROM range(0, k) r(t)) AS ln_c FROM (SELECT unnest([200, 2000, 20000]) AS n), (SELECT unnest([5, 10]) AS k))")
def theta_grid(spark, d):
    rows = [(n, k, round(B.log_choose(n, k), 6), round(B.theta_anchor(n, k, 3, 0.01, 0.01, 15.0, 5.0) / 1e6, 4)) for n in (200, 2000, 20000) for k in (5, 10)]
    return spark.createDataFrame(rows, "n bigint, k int, log_choose double, anchor_millions double")


def _greedy_sql() -> str:
    """Three greedy steps on the mean objective, unrolled."""
    out = [f"{_RR}, s0 AS (SELECT i, lens_id, comm_id, node_id, alpha_ppm::BIGINT * n AS w FROM rr JOIN comms USING (lens_id, comm_id))"]
    for k in range(3):
        out.append(f"p{k} AS MATERIALIZED (SELECT node_id, sum(w)::BIGINT AS gain FROM s{k} GROUP BY node_id ORDER BY gain DESC, node_id LIMIT 1)")
        out.append(f"s{k + 1} AS (SELECT * FROM s{k} WHERE (i, lens_id, comm_id) NOT IN (SELECT (i, lens_id, comm_id) FROM s{k} WHERE node_id = (SELECT node_id FROM p{k})))")
    return ", ".join(out) + " " + " UNION ALL ".join(f"SELECT {k + 1}::INTEGER AS rank, node_id FROM p{k}" for k in range(3))


def _greedy(mode: str):
    def run(spark, d):
        _, lenses, rows = samples(spark, d)
        picks = P.greedy_cover(rows, lenses.comms, 3, P.Objective("mean"), THETA, mode)
        return spark.createDataFrame([(k + 1, int(v)) for k, v in enumerate(picks)], "rank int, node_id bigint")

    return run


for _m in ("naive", "lazy"):
    query(_greedy_sql(), f"greedy_cover_k3_{_m}")(_greedy(_m))


@query(_greedy_sql())
def greedy_cover_k3_array(spark, d):
    _, _, arrays = setup(spark, d)
    sets = P.ArraySets.gather(arrays, [R.sample_array(spark, arrays, 0, THETA, 42, STREAM)], THETA)
    return spark.createDataFrame([(k + 1, v) for k, v in enumerate(sets.greedy(3, P.Objective("mean")).picks)], "rank int, node_id bigint")


@query("SELECT 0::BIGINT AS violations")
def greedy_trace_valid(spark, d):
    """Each pick of the batched greedy has the largest gain that is left."""
    _, lenses, rows = samples(spark, d)
    picks = P.greedy_cover(rows, lenses.comms, 4, P.Objective("mean"), THETA, "lazy")
    bad, done = 0, []
    for v in picks:
        seeds = spark.createDataFrame([(x,) for x in done], "node_id long")
        g = P.gains(rows.join(P.covered(rows, seeds), P.KEY, "left_anti"), lenses.comms).groupBy("node_id").agg(F.sum("gain").alias("g"))
        r = g.agg(F.max("g").alias("top"), F.max(F.when(F.col("node_id") == v, F.col("g"))).alias("mine")).first()
        bad += r["top"] != r["mine"]
        done.append(v)
    return spark.createDataFrame([(bad,)], "violations bigint")


def _cascade_sql(runs: int) -> str:
    key = coin_sql("(SELECT c.i, e.src, e.dst, e.p_num, e.p_den FROM c JOIN edges e ON e.src = c.node_id)", "coin", str(base(42, 11)), ["i", "src", "dst"])
    return f"WITH RECURSIVE edges AS MATERIALIZED ({S.weighted(S.CUSTOMERS)}), {_TOP}, c AS (SELECT i, node_id FROM range(0, {runs}) t(i), top UNION SELECT i, dst FROM {key} WHERE coin * p_den < p_num * {FULL})"


@query(f"{_cascade_sql(5)} SELECT i, node_id FROM c")
def cascade_rounds(spark, d):
    e = cut(G.weights(G.customers_pairs(spark, d)))
    return D.cascade(e, P.degree_seeds(e, 3).select("node_id"), 5).select("i", "node_id")


@query(f"{_cascade_sql(5)} SELECT i, node_id FROM c")
def reach_array_form(spark, d):
    g, _, arrays = setup(spark, d)
    return D.reach(spark, arrays.csr, [r["node_id"] for r in top3(g).collect()], 0, 5)


@query(f"{_cascade_sql(50)} SELECT round(avg(n), 6)::DOUBLE AS mean, 50::INTEGER AS runs FROM (SELECT i, count(*) AS n FROM c GROUP BY i)")
def mc_spread_fixed_seeds(spark, d):
    g, _, arrays = setup(spark, d)
    got = D.reach(spark, arrays.csr, [r["node_id"] for r in top3(g).collect()], 0, 50)
    return D.spread_mc(got, 50).select(F.round("mean", 6).alias("mean"), "runs")


@query(f"{_cascade_sql(20)}, {S.lens_ctes('customers')} SELECT lens_id::INTEGER AS lens_id, comm_id, round(count(*) / 20.0, 6)::DOUBLE AS x FROM c JOIN members USING (node_id) GROUP BY lens_id, comm_id")
def community_reach(spark, d):
    g, lenses, arrays = setup(spark, d)
    got = D.reach(spark, arrays.csr, [r["node_id"] for r in top3(g).collect()], 0, 20)
    return D.community_reach(got, lenses.members, 20).withColumn("x", F.round("x", 6))


@query(f"{_cascade_sql(10)}, {S.lens_ctes('customers')} SELECT i, lens_id::INTEGER AS lens_id, count(DISTINCT comm_id) AS touched FROM c JOIN members USING (node_id) GROUP BY i, lens_id")
def fair_touched(spark, d):
    g, lenses, arrays = setup(spark, d)
    return fair.touched(D.reach(spark, arrays.csr, [r["node_id"] for r in top3(g).collect()], 0, 10), lenses.members)


#: A hand-made graph and its answer: spreads over all live-edge subsets.
LOOP5 = [(0, 1, 0.5), (1, 2, 0.25), (0, 2, 0.5), (2, 3, 1.0), (3, 0, 0.2)]


@query("SELECT * FROM (VALUES (0::BIGINT, 2.625::DOUBLE), (1::BIGINT, 1.55::DOUBLE), (2::BIGINT, 2.3::DOUBLE), (3::BIGINT, 1.4125::DOUBLE)) t(seed, spread)")
def spread_exact_loop(spark, d):
    out = [D.spread_exact(spark, LOOP5, [s], [0, 1, 2, 3]).agg(F.round(F.sum("probability"), 9).alias("spread")).select(F.lit(s).cast("bigint").alias("seed"), "spread") for s in range(4)]
    return out[0].unionByName(out[1]).unionByName(out[2]).unionByName(out[3])


#: Customers 1, 5 and 9 are seeds; every fourth customer, they too, has one sure edge to the next if it has orders.
_TOUCH = "edges AS (SELECT DISTINCT o_custkey AS src, o_custkey + 1 AS dst FROM orders WHERE o_custkey % 4 = 1 AND o_custkey + 1 IN (SELECT c_custkey FROM customer)), reached AS (SELECT unnest([1, 5, 9]) AS node_id UNION SELECT dst FROM edges WHERE src IN (1, 5, 9))"


@query(f"WITH {S.lens_ctes('customers')}, {_TOUCH} SELECT lens_id::INTEGER AS lens_id, count(DISTINCT comm_id) FILTER (WHERE node_id IN (SELECT node_id FROM reached)) AS touched, count(DISTINCT comm_id) AS communities FROM members GROUP BY lens_id")
def ex_touch_three_lenses(spark, d):
    """Three customers and those next to them are reached for sure; how many of the nations, regions and segments they touch."""
    pairs = load(spark, d, "orders").where("o_custkey % 4 = 1").select(F.col("o_custkey").alias("src"), (F.col("o_custkey") + 1).alias("dst")).distinct()
    pairs = pairs.join(load(spark, d, "customer").select(F.col("c_custkey").alias("dst")), "dst", "left_semi")
    m = problem_lenses(spark, d).members
    got = D.cascade(G.weights(pairs, "constant", 1, 1), spark.createDataFrame([(1,), (5,), (9,)], "node_id long"), 1)
    return fair.touched(got, m).join(m.groupBy("lens_id").agg(F.count_distinct("comm_id").alias("communities")), "lens_id").select("lens_id", "touched", "communities")


# ---- searches ---------------------------------------------------------------------------------------
def _problem(spark, d, name="customers", inverses=1, pick=None):
    from fairseed.plans.experiments import attribute_problem

    return attribute_problem(spark, d, name, inverses, pick)


def _settings(k=3, **kw):
    from fairseed.plans.search import Settings

    return Settings(k, **kw)


def _solved(spark, d, name="customers"):
    """A problem with its references."""
    from fairseed.plans.search import reference

    p, g, lenses = _problem(spark, d, name)
    reference(p, 3)
    return p, g, lenses


_TRACE = "round int, c double, c_lo double, c_hi double, h_lo double, h_hi double, need double, ok boolean, how string, groups bigint, certified boolean"


def _searched(name):
    def run(spark, d):
        from fairseed.plans.search import saturation_search as search

        p, _, _ = _solved(spark, d, name)
        r = search(p, _settings())
        t = spark.createDataFrame([tuple(x.values()) for x in r.trace], _TRACE)
        return t.select("*", F.lit(r.certified).alias("all_certified"), F.lit(r.rho_lo).alias("rho_lo"), F.lit(r.warning).alias("warning"), F.array(*[F.lit(int(v)).cast("bigint") for v in r.seeds]).alias("seeds"))

    return run


#: The flagship: seeds that are fair under all lenses, with the trace of the search.
query(name="saturation_search")(_searched("customers"))
query(name="saturation_search_parts")(_searched("parts"))


@query("SELECT 0::BIGINT AS violations")
def saturation_trace_invariants(spark, d):
    from fairseed.plans.search import saturation_search as search

    p, _, _ = _solved(spark, d)
    s = _settings()
    r = search(p, s)
    n = len(p.lenses)
    bad = sum(not (t["c_lo"] < t["c"] < t["c_hi"]) or t["ok"] != (t["h_lo"] >= B.outer_goal(t["c"], n, s.eps)) for t in r.trace)
    bad += len(r.trace) > B.rounds(s.eps)
    bad += sum((b["c_hi"] - b["c_lo"]) > (a["c_hi"] - a["c_lo"]) * 5 / 6 + 1e-9 for a, b in zip(r.trace, r.trace[1:], strict=False))
    bad += len(set(r.seeds)) != len(r.seeds) or len(r.seeds) > s.size(n)
    return spark.createDataFrame([(int(bad),)], "violations bigint")


@query()
def certificate_gap(spark, d):
    """Lower over upper bound of the surrogate in each round of the search."""
    return _searched("customers")(spark, d).select("round", "c", "how", (F.col("h_lo") / F.col("h_hi")).alias("gap"))


def _seed_rows(spark, seeds):
    return spark.createDataFrame([(k + 1, int(v)) for k, v in enumerate(seeds)], "rank int, node_id bigint")


@query()
def two_phase_select(spark, d):
    from fairseed.plans.search import two_phase_select as solve

    return _seed_rows(spark, solve(_solved(spark, d)[0], _settings(), 0.6).seeds)


@query()
def two_phase_select_no_anchors(spark, d):
    from fairseed.plans.search import two_phase_select as solve

    return _seed_rows(spark, solve(_solved(spark, d)[0], _settings(anchors=False), 0.6).seeds)


@query()
def incremental_select(spark, d):
    from fairseed.plans.search import incremental_select as grow

    return _seed_rows(spark, grow(_solved(spark, d)[0], _settings(), 0.6).seeds)


@query()
def minimize_seeds(spark, d):
    from fairseed.plans.search import minimize_seeds as least

    return _seed_rows(spark, least(_solved(spark, d)[0], _settings(), 0.5).seeds)


@query()
def stopping_rule(spark, d):
    from fairseed.plans.search import stopping_estimate

    p, g, _ = _solved(spark, d)
    v, n, done = stopping_estimate(p, [r["node_id"] for r in P.degree_seeds(g.edges, 10).collect()], 0.9, 0.3, 0.05)
    return spark.createDataFrame([(float(v), int(n), done)], "estimate double, groups bigint, done boolean")


@query()
def reference_values(spark, d):
    p, _, _ = _solved(spark, d)
    return spark.createDataFrame([(q, float(p.greedy_values[q]), float(p.refs[q])) for q in p.lenses], "lens_id int, sigma_greedy double, ref double")


@query()
def single_lens_select(spark, d):
    from fairseed.plans.search import single_lens_select as solve

    p, _, _ = _problem(spark, d)
    return _seed_rows(spark, solve(p, 0, 5, 5)[0])


@query()
def spread_select(spark, d):
    """Plain influence maximization: one lens, one community of all nodes, weight 1."""
    from fairseed.plans.search import Problem, single_lens_select as solve

    g, _, _ = setup(spark, d, "parts")
    return _seed_rows(spark, solve(Problem(spark, g, R.plain_lens(g.nodes)), 0, 5, 5)[0])


def _baseline(name: str) -> None:
    @query(name=name)
    def run(spark, d):
        from fairseed.plans.experiments import run_method

        p, g, lenses = _solved(spark, d)
        return _seed_rows(spark, run_method(p, g, lenses, _settings(), name).seeds)


for _b in ("base_ratio_greedy", "base_best_lens", "base_mean_flat", "base_mean_alpha"):
    _baseline(_b)


@query()
def base_monte_carlo_greedy(spark, d):
    """Hill climbing by simulation over all customers."""
    from fairseed.plans.baselines import monte_carlo_greedy

    return _seed_rows(spark, monte_carlo_greedy(_solved(spark, d)[0], 2, 0.9, 30).seeds)


@query(f"SELECT node_id FROM {coin_sql('(SELECT p_partkey AS node_id FROM part)', 'u', str(base(42, 31)), ['node_id'])} ORDER BY u, node_id LIMIT 10")
def base_random(spark, d):
    return P.random_seeds(G.node_table(spark, d, "parts"), 10)


@query(f"SELECT src AS node_id, count(*) AS d FROM ({S.PARTS}) GROUP BY src ORDER BY 2 DESC, 1 LIMIT 10")
def base_degree(spark, d):
    return P.degree_seeds(G.parts_pairs(spark, d), 10)


@query()
def worst_case_cost(spark, d):
    rows = [(e, B.worst_case_cost(e, 36, 231_458, 2000, 100.0, 50.0, 0.3, 5.2, 10, 0.004, e / 18)) for e in (0.1, 0.05, 0.01)]
    return spark.createDataFrame(rows, "eps double, operations double")
