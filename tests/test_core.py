"""Definitions, sampling, bounds, selection and search against exact or brute-force values."""

import itertools
import math

import numpy as np
import pytest
from compare import SF
from pyspark.sql import functions as F

from fairseed.functions import bounds as B
from fairseed.functions import fair
from fairseed.functions.coin import FULL, absorb, absorb_np, base
from fairseed.operators import csr as csr_module
from fairseed.operators import graphs as G
from fairseed.operators import lenses as L
from fairseed.operators import rr as R
from fairseed.operators import select as P
from fairseed.operators.csr import Csr
from fairseed.operators.diffusion import cascade, reach, spread_exact
from fairseed.plans.experiments import attribute_problem
from fairseed.plans.baselines import monte_carlo_greedy, simulated
from fairseed.plans.search import Problem, Settings, floors, measure, minimize_seeds, reference, saturation_search, single_lens_select, stopping_estimate


@pytest.fixture(scope="module")
def parts(spark):
    return attribute_problem(spark, SF, "parts", 1)


def keyed(rows):
    return sorted(tuple(-1 if v is None else v for v in r) for r in rows)


def test_coin_values():
    for keys, value in (((0, 0, 0), 1259963135), ((1, 2, 3), 1364766333)):
        h = absorb(0, 77)
        for k in keys:
            h = absorb(h, k)
        assert h == value
    h = np.full(1_000_000, absorb(0, 77), np.int64)
    x = np.arange(1_000_000)
    for k in (x // 1000, x // 40 % 25, x % 40):
        h = absorb_np(h, k)
    assert h.sum() == 2147309163808540 and len(np.unique(h)) == 999_848 and (h < 429496730).sum() == 99_758
    assert base(1, 2) != base(2, 1) and absorb(5, 1 << 40) != absorb(5, 1 << 41)


def test_budgets_and_bounds():
    assert [B.saturated(k, 3, 0.1) for k in (50, 100, 150, 200)] == [260, 520, 779, 1039]
    assert [B.saturated(100, 3, e) for e in (0.05, 0.01)] == [589, 750]
    assert [B.saturated(100, n, 0.1) for n in (2, 4, 5, 6)] == [479, 549, 571, 589]
    assert [B.rounds(e) for e in (0.1, 0.05, 0.01)] == [13, 17, 26]
    for lam, theta, delta, lo, hi in ((50, 100, 0.05, 0.345741, 0.705613), (400, 1000, 0.01, 0.342295, 0.465477), (0, 100, 0.05, 0, 0.059915), (9000, 10000, 0.001, 0.865196, 0.935959)):
        assert abs(B.lower(lam, theta, delta) - lo) < 1e-6 and abs(B.upper(lam, theta, delta) - hi) < 1e-6
    rng = np.random.default_rng(0)
    x = rng.random((2000, 400)) < 0.1
    held = np.mean([B.lower(s, 400, 0.05) <= 0.1 <= B.upper(s, 400, 0.05) for s in x.sum(1)])
    assert held >= 0.9


def test_exact_spread_and_reverse_estimates_agree(spark):
    nodes = [0, 1, 2, 3]
    edges = [(0, 1, 0.5), (1, 2, 0.25), (0, 2, 0.5), (2, 3, 1.0), (3, 0, 0.2)]
    csr = Csr(np.array(nodes), np.array([e[0] for e in edges]), np.array([e[1] for e in edges]), np.array([1, 1, 1, 1, 1]), np.array([2, 4, 2, 1, 5]))
    for s, want in zip(nodes, (2.625, 1.55, 2.3, 1.4125), strict=True):
        assert abs(spread_exact(spark, edges, [s], nodes).agg(F.sum("probability")).first()[0] - want) < 1e-9
        i, _ = csr.forward(np.arange(20_000), np.array([s]), base(1, 2))
        assert abs(len(i) / 20_000 - want) < 0.05
    root = np.tile(np.arange(4), 5000)
    key = absorb_np(np.full(20_000, base(9), np.int64), np.arange(20_000))
    s, v, _ = csr.backward(key, root)
    for node, want in zip(nodes, (2.625, 1.55, 2.3, 1.4125), strict=True):
        assert abs((v == node).sum() / 20_000 * 4 - want) < 0.08


def test_cascade_visits_what_reachability_visits(spark):
    g = G.graph(spark, SF, "customers")
    e = G.cut(g.edges)
    csr = Csr.of(g.nodes, e, 10**6)
    a = {(r["i"], r["node_id"]) for r in cascade(e, spark.createDataFrame([(1,), (7,)], "node_id long"), 6).collect()}
    b = {(r["i"], r["node_id"]) for r in reach(spark, csr, [1, 7], 0, 6).collect()}
    assert a == b


def test_join_form_equals_array_form(spark, parts):
    p, g, lenses = parts
    for kw in ({}, {"model": "lt"}, {"share": "all"}):
        a = R.long_form(R.sample_array(spark, p.arrays, 0, 3, 42, 5, **kw)).collect()
        assert keyed(a) == keyed(R.sample_join(spark, g, lenses, 0, 3, 42, 5, **kw).collect())
    anchors = spark.createDataFrame([(5,), (17,)], "node_id long")
    a = R.long_form(R.sample_array(spark, p.arrays, 0, 3, 42, 5, [5, 17])).collect()
    assert keyed(a) == keyed(R.sample_join(spark, g, lenses, 0, 3, 42, 5, anchors).collect())


def test_anchored_coverage_is_full_coverage(spark, parts):
    p, _, _ = parts
    full = P.ArraySets.gather(p.arrays, [R.sample_array(spark, p.arrays, 0, 100, 42, 8)], 100)
    cut = P.ArraySets.gather(p.arrays, [R.sample_array(spark, p.arrays, 0, 100, 42, 8, [3, 90])], 100)
    for extra in ([], [11], [40, 77, 120]):
        assert np.allclose(full.value([3, 90, *extra]), cut.value([3, 90, *extra]))


def test_greedy_forms_agree(spark, parts):
    p, _, lenses = parts
    reference(p, 3, max_groups=512)
    comp = R.sample_array(spark, p.arrays, 0, 60, 42, 6).cache()
    sets = P.ArraySets.gather(p.arrays, [comp], 60)
    ob = P.Objective("surrogate", p.ref_list(), 0.5)
    want = sets.greedy(4, ob).picks
    rows = R.long_form(comp)
    assert P.greedy_cover(rows, lenses.comms, 4, ob, 60, "naive") == want == P.greedy_cover(rows, lenses.comms, 4, ob, 60, "lazy")
    with pytest.raises(ValueError):
        P.greedy_cover(rows, lenses.comms, 1, P.Objective("ratio", p.ref_list()), 60, "lazy")


def test_upper_bound_holds_and_greedy_is_near_the_optimum(spark):
    ids = np.arange(9)
    rng = np.random.default_rng(2)
    src, dst = rng.integers(0, 9, 24), rng.integers(0, 9, 24)
    ok = src != dst
    csr = Csr(ids, src[ok], dst[ok], np.ones(ok.sum(), np.int64), np.full(ok.sum(), 3))
    a = R.Arrays(csr, np.array([0, 0]), np.array([0, 1]), np.array([5, 4]), np.array([700_000, 200_000]), np.array([0, 5, 9]), ids, [0])
    s, v, _ = a.sample(np.arange(300), 1, 1)
    at = np.concatenate([[0], np.cumsum(np.bincount(s, minlength=600))])
    sets = P.ArraySets(a, np.tile([0, 1], 300), at, v, np.zeros(600, bool), 300)
    for k in (1, 2, 3):
        g = sets.greedy(k, P.Objective("lens"), k=k)
        best = max(sets.value(list(c))[0] for c in itertools.combinations(range(9), k))
        assert g.upper[0] >= best - 1e-9 and sets.value(g.picks)[0] >= (1 - 1 / math.e) * best - 1e-9
        assert abs(g.values[-1][0] - sets.value(g.picks)[0]) < 1e-9


def test_smallest_ratio_is_not_submodular():
    ob = P.Objective("ratio", (1.0, 1.0))
    e = 1e-6
    gain_empty = ob.gains(np.array([0.0, 0.0]), np.array([[e, 1.0]]))[0]
    gain_after = ob.gains(np.array([1.0, e]), np.array([[e, 1.0]]))[0]
    assert gain_empty < 1e-5 and gain_after > 0.99 and not ob.submodular


def test_welfare_forms(spark):
    v = spark.createDataFrame([(1.0, 4.0, 0.5)], "x double, n double, a double").select(fair.value(F.col("x"), F.col("n"), F.col("a"), "welfare")).first()[0]
    assert abs(v - 2) < 1e-12
    w = R.series_weights(0.5, 4)
    miss = [1.0]
    for t in range(1, 5):
        miss.append(miss[-1] * (60 - t + 1) / (100 - t + 1))
    assert abs(1 - sum(b * m for b, m in zip(w, miss[1:], strict=True)) - 0.637219) < 1e-6


def test_search_keeps_its_promises(spark, parts):
    p, g, lenses = parts
    p.used_streams.clear()
    p.refs = {}
    reference(p, 3, max_groups=1024, start=512)
    s = Settings(3, start=512)
    r = saturation_search(p, s)
    assert r.certified and not r.warning and all(t["how"] != "cap" for t in r.trace)
    assert len(r.seeds) <= s.size(4) and len(set(r.seeds)) == len(r.seeds)
    assert len(r.trace) <= B.rounds(s.eps)
    c = max(t["c"] for t in r.trace if t["ok"])
    assert measure(p, g.nodes, lenses, r.seeds, 200)[0] >= c * (1 - s.eps / 3) * 0.9
    least = minimize_seeds(p, s, 0.3)
    assert least.certified and len(least.seeds) < len(r.seeds)
    with pytest.raises(ValueError):
        p.stream(7, 50, 0)


def toy(spark, seed=3, n=24):
    """A small random graph with two lenses."""
    rng = np.random.default_rng(seed)
    pairs = {(int(a), int(b)) for a, b in rng.integers(0, n, (3 * n, 2)) if a != b}
    g = G.Graph(spark.range(n).select(F.col("id").alias("node_id")), G.cut(G.weights(spark.createDataFrame(sorted(pairs), "src long, dst long"))))
    groups = {q: spark.createDataFrame([(v, int(c)) for v, c in enumerate(rng.integers(0, m, n))], "node_id long, comm_id long") for q, m in enumerate((3, 4))}
    lenses = L.build(groups, n)
    return g, L.Lenses(G.cut(lenses.members), G.cut(lenses.comms))


def test_a_search_that_runs_out_of_groups_is_not_certified(spark):
    g, lenses = toy(spark)
    p = Problem(spark, g, lenses)
    reference(p, 2, max_groups=512)
    r = saturation_search(p, Settings(2, 0.3, max_groups=16, start=8))
    refused = [t for t in r.trace if not t["ok"]]
    assert any(t["how"] == "cap" for t in refused) and not r.certified and "max_groups" in r.warning
    p.used_streams.clear()
    full = saturation_search(p, Settings(2, 0.3, start=8))
    assert full.certified and full.rho_lo >= r.rho_lo and all(t["how"] in ("ratio", "outer", "below", "estimate") for t in full.trace)


def test_tables_give_the_picks_of_arrays(spark):
    """Without arrays, and without gathering, a search finds the same seeds as with both."""
    g, lenses = toy(spark)
    s, found = Settings(1, 0.8, max_groups=32, start=16), []
    for kw in ({}, {"gather": 0}, {"array_edges": 0}):
        p = Problem(spark, g, lenses, **kw)
        assert p.joins == ("array_edges" in kw)
        reference(p, 1, max_groups=32, start=32)
        r = saturation_search(p, s)
        found.append(([round(x, 9) for x in p.ref_list()], r.uncertified, [round(t["h_lo"], 9) for t in r.trace], [round(t["h_hi"], 9) for t in r.trace], r.certified, round(measure(p, g.nodes, lenses, r.uncertified, 40)[0], 9)))
    assert found[0] == found[1] == found[2]


def test_sequential_rule_and_floors(spark):
    g, lenses = toy(spark)
    p = Problem(spark, g, lenses)
    reference(p, 2, max_groups=256)
    assert stopping_estimate(p, [0, 1], 0.9, 0.001, 0.05, most=1000)[2] is False
    value, groups, done = stopping_estimate(p, [0, 1, 2, 3], 0.9, 0.3, 0.05, purpose=(8, 1))
    truth = sum(min(x, 0.9) for x in measure(p, g.nodes, lenses, [0, 1, 2, 3], 4000)[1].values())
    assert done and groups > 256 and abs(value - truth) <= 0.3 * truth
    width = p.arrays.width()
    for k in (1, 3):
        low = floors(p, Settings(k), 0.5)
        assert 0 < low.sigma_min <= low.sigma_max and 0 < low.h_min <= 0.5 * len(width)
    cap = [B.theta_completion(p.n, 0, 8, 2, 2, e, 0.01, 0.5, 0.1) for e in (0.1, 0.05, 0.01)]
    assert cap == sorted(cap)


def test_jumps_find_live_edges_as_often_as_coins(spark):
    """A hub with many in-edges of small probability: mean and variance of the live ones agree."""
    m, runs = 5000, 4000
    csr = Csr(np.arange(m + 1), np.arange(1, m + 1), np.zeros(m, np.int64), np.ones(m, np.int64), np.full(m, m))
    key = absorb_np(np.full(runs, base(3), np.int64), np.arange(runs))
    got = {}
    for model in ("skip", "ic"):
        s, _, _ = csr.backward(key[:400] if model == "ic" else key, np.zeros(400 if model == "ic" else runs, np.int64), None, model)
        n = np.bincount(s) - 1
        got[model] = (n.mean(), n.var())
    assert abs(got["skip"][0] - 1) < 0.1 and abs(got["skip"][1] - 1) < 0.2
    assert abs(got["ic"][0] - 1) < 0.25 and abs(got["ic"][1] - 1) < 0.5
    s, v, _ = Csr(np.arange(3), np.array([1, 2]), np.array([0, 1]), np.ones(2, np.int64), np.ones(2, np.int64)).backward(key[:50], np.zeros(50, np.int64), None, "skip")
    assert len(s) == 150


def test_weighted_roots_agree_with_groups(spark, parts):
    p, _, _ = parts
    seeds = p.arrays.csr.ids[:30].tolist()
    by_group = P.ArraySets.gather(p.arrays, [R.sample_array(spark, p.arrays, 0, 600, 42, 60)], 600).value(seeds)
    by_weight = {r["lens_id"]: r["sigma"] for r in R.estimate_weighted(spark, p.arrays, seeds, 0, 6000, 42, 61).collect()}
    assert np.allclose([by_weight[q] for q in p.lenses], by_group, rtol=0.25)


def test_hill_climbing_takes_all_nodes_and_the_best_one(spark):
    g, lenses = toy(spark)
    p = Problem(spark, g, lenses)
    reference(p, 1, max_groups=256)
    one = monte_carlo_greedy(p, 1, 0.9, 200).seeds
    score = {r["node_id"]: np.minimum(np.array(r["values"]) / np.array(p.ref_list()), 0.9).sum() for r in simulated(p, [], list(range(24)), 200).collect()}
    assert len(score) == 24 and one == [max(score, key=lambda v: (round(score[v], 9), -v))]
    rho = {v: sum(min(x, 0.9) for x in measure(p, g.nodes, lenses, [v], 200, 950)[1].values()) for v in list(score)[:3]}
    assert all(abs(score[v] - rho[v]) < 1e-9 for v in rho)


def test_truncated_estimates_are_low_on_average(spark, parts):
    p, _, _ = parts
    seeds = p.arrays.csr.ids[:10].tolist()
    big = P.ArraySets.gather(p.arrays, [R.sample_array(spark, p.arrays, 0, 3000, 42, 62)], 3000).value(seeds)
    bias = []
    for theta in (2, 32):
        rows = [P.ArraySets.gather(p.arrays, [R.sample_array(spark, p.arrays, k * theta, (k + 1) * theta, 42, 63)], theta).value(seeds) for k in range(30)]
        bias.append(float(np.mean([np.minimum(r / big, 1.0).sum() for r in rows]) - len(big)))
    assert bias[0] < bias[1] < 0.01


def test_leiden_forms_agree(spark):
    rng = np.random.default_rng(1)
    e = spark.createDataFrame([(int(a), int(b)) for a, b in rng.integers(0, 30, (60, 2)) if a != b and a // 10 == b // 10], "src long, dst long")
    nodes = spark.range(32).select(F.col("id").alias("node_id"))
    got = [{r["node_id"]: r["comm_id"] for r in L.leiden(e, nodes, levels=1, rounds=4, one_task=k).collect()} for k in (10**6, 0)]
    assert got[0] == got[1] and len(got[0]) == 32


def test_over_full_keys_stay_whole(spark):
    links = spark.createDataFrame([("a", v) for v in range(40)] + [("b", v) for v in (50, 51, 52)], "k string, v long")
    e = G._capped_pairs(links, "k", "v", 10)
    assert e.count() == 2 * 39 + 6
    nodes = links.select(F.col("v").alias("node_id")).distinct()
    assert {r["component"] for r in G.connected(e, nodes).collect()} == {0, 50}


def test_vote_cases(spark):
    e = spark.createDataFrame([(1, 2), (1, 3), (1, 4), (5, 2), (5, 6), (5, 3)], "src long, dst long")
    nodes = spark.createDataFrame([(k,) for k in range(1, 8)], "node_id long")
    own = spark.createDataFrame([(1, 0), (1, 1), (2, 0), (3, 1), (4, 1), (6, 0)], "node_id long, comm_id long")
    got = {r["node_id"]: r["comm_id"] for r in L.vote(e, nodes, own).collect()}
    assert got == {1: 1, 2: 0, 3: 1, 4: 1, 5: 0, 6: 0, 7: -1}


def test_size_classes(spark):
    sizes = spark.createDataFrame([(0, k, n) for k, n in enumerate((19, 20, 49, 50))], "lens_id int, comm_id long, n long")
    a = [r["alpha_ppm"] for r in L.weights(sizes, 100).orderBy("comm_id").collect()]
    assert 1 <= a[0] < 10**6 and 1 <= a[1] < 10**5 and 1 <= a[2] < 10**5 and 1 <= a[3] < 10**4


def test_communities_of_two_cliques(spark):
    e = [(a, b) for a in range(5) for b in range(a)] + [(a + 5, b + 5) for a in range(5) for b in range(a)] + [(4, 5)]
    edges, nodes = spark.createDataFrame(e, "src long, dst long"), spark.range(10).select(F.col("id").alias("node_id"))
    found = L.leiden(edges, nodes)
    got = {r["node_id"]: r["comm_id"] for r in found.collect()}
    assert len({got[v] for v in range(5)}) == 1 and len({got[v] for v in range(5, 10)}) == 1 and got[0] != got[9]
    assert abs(L.modularity(edges, found).first()[0] - 0.452381) < 1e-6
    assert L.agreement(found, found).first()["nmi"] == pytest.approx(1.0)


def test_label_propagation_stops_on_a_cycle(spark):
    e = spark.createDataFrame([(0, 1), (1, 2), (2, 3), (3, 0)], "src long, dst long")
    nodes = spark.range(4).select(F.col("id").alias("node_id"))
    init = spark.createDataFrame([(0, 0), (1, 1), (2, 0), (3, 1)], "node_id long, comm_id long")
    got = L.label_propagation(e, nodes, init, 6).collect()
    assert len({r["comm_id"] for r in got}) == 1


def test_components_by_joins_and_in_one_task(spark):
    e = spark.createDataFrame([(1, 2), (3, 2), (7, 8)], "src long, dst long")
    nodes = spark.createDataFrame([(k,) for k in (1, 2, 3, 7, 8, 9)], "node_id long")
    want = {1: 1, 2: 1, 3: 1, 7: 7, 8: 7, 9: 9}
    for limit in (0, 100):
        assert {r["node_id"]: r["component"] for r in G.connected(e, nodes, one_task=limit).collect()} == want
    assert FULL == 1 << 32


def test_caps_are_whole_groups_when_no_sample_met_the_best_set():
    """References estimated as nothing lie below what a set is worth without any spread; the caps must not fall to zero."""
    none, own, width = [1e-12] * 3, [0.5, 0.4, 0.3], [3000.0, 2000.0, 1000.0]
    low = B.floors(own, none, width, 0.9, 0.5)
    assert low.sigma_max >= low.sigma_min
    sp = B.split(3, 0.9, 0.05, low.h_min)
    assert B.theta_completion(15_000, 0, 3, 1, 3, sp.e1, sp.d2, low.sigma_max, low.sigma_min) > 1000


def test_no_pair_of_nodes_that_meet_no_set(spark, monkeypatch):
    """As its SQL, the query over all pairs has no row when the candidates are in no set."""
    from fairseed import catalog
    from fairseed.catalog import methods

    catalog.load_all()
    nodes = spark.range(9).select(F.col("id").alias("node_id"))
    graph = G.Graph(nodes, spark.createDataFrame([(v, 9, 1, 9, v) for v in range(9)], "src bigint, dst bigint, p_num bigint, p_den bigint, pos int"))
    lenses = L.Lenses(None, spark.createDataFrame([(0, 0, 10, 1000)], "lens_id int, comm_id bigint, n bigint, alpha_ppm int"))
    rows = spark.createDataFrame([(0, 0, 0, 50, False)], "i bigint, lens_id int, comm_id bigint, node_id bigint, hit_anchor boolean")
    monkeypatch.setattr(methods, "samples", lambda *_, **__: (graph, lenses, rows))
    assert catalog.QUERIES["exhaustive_pair"](spark, SF).count() == 0


def test_edges_come_to_the_driver_packed(spark, monkeypatch):
    """The arrays are those of the edges, which are never gathered as one table of rows."""
    nodes = spark.range(0, 50, 2).select(F.col("id").alias("node_id"))
    edges = spark.range(0, 200, 1, 5).select((F.col("id") * 7 % 25 * 2).alias("src"), (F.floor(F.col("id") / 8) * 2).alias("dst"), F.lit(1).cast("bigint").alias("p_num"), (F.col("id") % 9 + 1).alias("p_den"))
    e = sorted(map(tuple, edges.collect()))
    inner = type(edges).toPandas
    monkeypatch.setattr(type(edges), "toPandas", lambda df: pytest.fail("gathered") if "src" in df.columns else inner(df))
    got = Csr.of(nodes, edges, 1000)
    want = Csr(np.arange(0, 50, 2), *(np.array(c) // 2 for c in list(zip(*e, strict=True))[:2]), *(np.array(c) for c in list(zip(*e, strict=True))[2:]))
    for x, y in zip((*got.in_, *got.out), (*want.in_, *want.out), strict=True):
        assert (x == y).all()
    with pytest.raises(ValueError):
        Csr.of(nodes, edges, 199)


@pytest.mark.parametrize("kinds", [1 << 16, 2])
def test_driver_holds_neither_rows_nor_wide_edges(spark, monkeypatch, kinds):
    """Graph and members become arrays without a row on the driver, in several pieces and also with too many
    probabilities for short numbers; an edge takes six bytes in each direction."""
    monkeypatch.setattr(csr_module, "KINDS", kinds)
    monkeypatch.setattr(csr_module, "CHUNK", 37)
    nodes = spark.range(0, 80, 2).select(F.col("id").alias("node_id"))
    e = [(int(s) * 2, int(t) * 2, 1, int(p)) for s, t, p in np.random.default_rng(3).integers([0, 0, 1], [40, 40, 4], (400, 3))]
    edges = spark.createDataFrame(e, "src bigint, dst bigint, p_num bigint, p_den bigint").repartition(5)
    lenses = L.build({0: L.random(nodes, 3, 1), 1: L.random(nodes, 2, 2)}, 40)
    slots = sorted((r["lens_id"], r["comm_id"], r["slot"], r["node_id"]) for r in lenses.members.collect())
    monkeypatch.setattr(type(edges), "toPandas", lambda df: pytest.fail("gathered") if "node_id" in df.columns or "src" in df.columns else df.toArrow().to_pandas())
    got = R.Arrays.of(G.Graph(nodes, edges), lenses)
    assert (got.csr.ids[got.member] == [s[3] for s in slots]).all()
    at = np.array(sorted((t // 2, s // 2, -(-FULL // p)) for s, t, _, p in e))
    for (start, other, limit), key, far in ((got.csr.in_, at[:, 0], at[:, 1]), (got.csr.out, at[:, 1], at[:, 0])):
        rows = np.array(sorted(zip(key, far, at[:, 2], strict=True)))
        assert (start == np.searchsorted(rows[:, 0], np.arange(41))).all() and (other == rows[:, 1]).all()
        mine = np.array(sorted(zip(np.repeat(np.arange(40), np.diff(start)), other, np.asarray(limit), strict=True)))
        assert (mine == rows).all()
    if kinds > 2:
        assert got.csr.half(False)._out is None and got.csr.half(True).in_ is None
        assert sum(x.nbytes for t in (got.csr.in_, got.csr.out) for x in (t[1], t[2].code)) == 12 * 400


def test_planted_classes_of_a_table(spark):
    """Every number of the table takes part in one edge end of its class; partners are mostly of the own community."""
    from fairseed.sources.planted import planted_on

    keys = spark.range(0, 9000, 3).select(F.col("id").alias("o_orderkey"))
    pairs, truth = planted_on(keys.repartition(7), 7)
    comm = {r["node_id"]: r["comm_id"] for r in truth.collect()}
    assert sorted(comm) == list(range(128)) and len(set(comm.values())) > 3
    got = {tuple(r) for r in pairs.collect()}
    assert all(0 <= a < 128 and 0 <= b < 128 and a != b and (b, a) in got for a, b in got)
    assert len({a for a, _ in got}) > 120 and sum(comm[a] == comm[b] for a, b in got) > 0.75 * len(got)
    assert {tuple(r) for r in planted_on(keys, 7)[0].collect()} == got
    assert {tuple(r) for r in planted_on(keys.where("o_orderkey <> 4500"), 7)[0].collect()} != got


def test_sweeps_and_examples_read_tables(spark):
    """Planted graphs and the example of three lenses take their nodes and edges from the given tables."""
    from fairseed import catalog
    from fairseed.plans.experiments import planted_problem

    catalog.load_all()
    assert planted_problem(spark, SF, 7, 2)[1].edges.count() > 128
    assert any(f.endswith("customer.parquet") for f in catalog.QUERIES["ex_touch_three_lenses"](spark, SF).inputFiles())


def peak_of(run):
    """(result, bytes that were held at most besides what was there before)."""
    import tracemalloc

    tracemalloc.start()
    out = run()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return out, peak


def test_edges_are_unpacked_where_they_lie():
    rng = np.random.default_rng(4)
    for m, n in ((0, 3), (1, 3), (17_798, 200), (2_000_001, 70_000)):
        key = np.sort((rng.integers(0, n, m) * n + rng.integers(0, n, m)) * csr_module.KINDS + rng.integers(0, 9, m))
        pair, code = np.divmod(key, csr_module.KINDS)
        want = np.searchsorted(pair // n, np.arange(n + 1)), pair % n, code
        (at, other, got), peak = peak_of(lambda key=key, n=n: csr_module.unpacked(key, n))
        assert (at == want[0]).all() and (other == want[1]).all() and (got == want[2]).all() and len(other) == len(got) == m
        assert m < 10**6 or peak < 5 * m + 40 * csr_module.CHUNK


def test_members_are_placed_a_part_at_a_time():
    rng = np.random.default_rng(5)
    size = np.array([200_000, 100_000, 299_999, 1])
    lens, comm = np.array([0, 0, 3, 3]), np.array([4, 7, 2, 9])
    rows = [np.repeat(lens, size), np.repeat(comm, size), np.concatenate([np.arange(k) for k in size]), rng.integers(0, 1000, size.sum()) * 2]
    mixed = rng.permutation(len(rows[0]))
    parts_ = [[c[k] for c in rows] for k in np.array_split(mixed, 60)]
    csr = Csr(np.arange(0, 2000, 2), *(np.zeros(0, np.int64) for _ in range(4)))
    a = R.Arrays(csr, lens, comm, size, size, np.concatenate([[0], np.cumsum(size)]), np.zeros(0, np.int64), [0, 3])
    member, peak = peak_of(lambda: a.placed(iter(parts_)))
    assert (member == rows[3] // 2).all() and peak < 20 * len(member)
    with pytest.raises(ValueError):
        a.placed(iter(parts_[1:]))


def test_edges_are_tossed_a_slice_at_a_time():
    """The same sets as from all coins at once, for small and large ids, without numbers for all edges of a level."""
    import tracemalloc

    from fairseed.functions.coin import absorb, absorb_np
    from fairseed.operators.csr import Csr

    rng = np.random.default_rng(3)
    n = 400
    key = np.unique(rng.integers(0, n * n, 60_000))
    src, dst = key // n, key % n
    src, dst = src[src != dst], dst[src != dst]
    for first in (0, 1 << 20, (1 << 32) + 5):
        csr = Csr(np.arange(n) + first, src, dst, np.ones(len(src), np.int64), np.bincount(dst, minlength=n)[dst])
        state = absorb_np(np.full(3, 7, np.int64), np.arange(3))
        s, v, _ = csr.backward(state, np.array([0, 5, 9]))
        for q, root in enumerate((0, 5, 9)):
            seen = todo = {root}
            while todo:
                at = [(int(a), int(b)) for b in todo for a in src[dst == b]]
                # keys of more than 32 bits are told apart by the array form in its own way
                coins = [int(absorb_np(absorb_np(state[q : q + 1], np.array([a + first])), np.array([b + first]))[0]) for a, b in at]
                if first < 1 << 32:
                    assert coins[:5] == [absorb(absorb(int(state[q]), a + first), b + first) for a, b in at[:5]]
                limit = [-(-(1 << 32) // int((dst == b).sum())) for _, b in at]
                todo = {a for (a, _), c, m in zip(at, coins, limit, strict=True) if c < m} - seen
                seen = seen | todo
            assert sorted(seen) == v[s == q].tolist()
    tracemalloc.start()
    csr.backward(absorb_np(np.full(4000, 7, np.int64), np.arange(4000)), np.arange(4000) % n)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 12_000_000  # one number for each edge of the first level: 4 MB of them alone


def test_label_propagation_by_arrays_and_by_joins(spark):
    """The array form gives the labels of the join form, also from given labels and with ends outside the nodes."""
    from fairseed.operators import lenses as L

    rng = np.random.default_rng(4)
    edges = spark.createDataFrame([(int(a), int(b)) for a, b in rng.integers(0, 60, (150, 2)) if a != b] + [(3, 99)], "src long, dst long")
    nodes = spark.range(61).withColumnRenamed("id", "node_id")
    start = nodes.selectExpr("node_id", "node_id % 5 - 1 AS comm_id")
    for init in (None, start):
        rows = [{r["node_id"]: r["comm_id"] for r in L.label_propagation(edges, nodes, init, 5, one_task=m).collect()} for m in (0, 1000)]
        assert rows[0] == rows[1] and len(rows[0]) == 61


def test_an_edge_comes_to_the_driver_as_one_number(spark, monkeypatch):
    """No column of the edges comes beside it; the arrays are those made from the four columns."""
    came = []

    def seen(df, rows, whole=csr_module.chunks):
        came.append(len(df.columns))
        return whole(df, rows)

    monkeypatch.setattr(csr_module, "chunks", seen)
    rows = [(30, 10, 1, 2), (20, 10, 1, 2), (10, 20, 1, 1), (30, 20, 1, 4)]
    edges = spark.createDataFrame(rows, "src long, dst long, p_num long, p_den long").repartition(3)
    got = Csr.of(spark.createDataFrame([(10,), (20,), (30,)], "node_id long"), edges, 10)
    assert came == [1, 1]  # the nodes, then the edges
    assert [x.tolist() for x in got.in_[:2]] == [[0, 2, 4, 4], [1, 2, 0, 2]]
    assert got.in_[2][np.arange(4)].tolist() == [1 << 31, 1 << 31, 1 << 32, 1 << 30]


def test_many_small_sets_are_gathered_without_an_object_for_each():
    """Communities of sets are found by arrays; a set takes tens of bytes."""
    import tracemalloc

    import pyarrow as pa

    n = 5_000
    nothing = np.zeros(0, np.int64)
    csr = Csr(np.arange(n), nothing, nothing, nothing, nothing)
    lens, comm = np.repeat([2, 5], n), np.tile(np.arange(n) * 3 - 1, 2)
    a = R.Arrays(csr, lens, comm, np.ones(2 * n, np.int64), np.ones(2 * n, np.int64), np.arange(2 * n + 1), np.tile(np.arange(n), 2), [2, 5])
    order = np.random.default_rng(5).permutation(np.tile(np.arange(2 * n), 20))
    nodes = pa.ListArray.from_arrays(pa.array(np.arange(len(order) + 1, dtype=np.int32)), pa.array(order % n))
    t = pa.table({"i": np.arange(len(order)), "lens_id": pa.array(lens[order].astype(np.int32)), "comm_id": comm[order], "nodes": nodes, "hit_anchor": np.zeros(len(order), bool)})
    tracemalloc.start()
    sets = P.ArraySets.gather(a, [t], 20)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (sets.comm == order).all() and peak < 56 * len(order)


def test_sweeps_have_no_limit_of_groups(spark, monkeypatch):
    """Settings of all sweeps leave searches to the theory's caps, references too."""
    from fairseed import catalog
    from fairseed.plans import experiments as X

    catalog.load_all()
    found, limits = [], []
    for name in ("family_problem", "planted_problem"):
        monkeypatch.setattr(X, name, lambda *a: (Problem.__new__(Problem), None, None))
    monkeypatch.setattr(X, "sweep", lambda spark, problems, settings, **kw: found.extend(settings))
    for name in [n for n in catalog.QUERIES if n.startswith(("exp_k_", "exp_eps_", "exp_l_", "exp_synth_"))]:
        catalog.QUERIES[name](spark, SF)
    assert len(found) > 40 and {s.max_groups for s in found} == {None}
    g, lenses = toy(spark)
    monkeypatch.setattr(X, "reference", lambda *a: limits.append(a[4]))
    X.compare(spark, "toy", (Problem(spark, g, lenses), g, lenses), found[:1], ())
    assert limits == [None]


def test_searches_of_a_sweep_go_on_to_a_verdict(spark):
    """With few hits in a group, 1,024 groups settle neither references nor heuristics; the sweeps' settings do."""
    from fairseed.catalog.experiments import _s
    from fairseed.plans.baselines import mean_greedy, ratio_greedy

    g, lenses = toy(spark, n=3000)
    p, s = Problem(spark, g, lenses), _s(1)
    assert not single_lens_select(p, 0, 1, 1, s.eps, s.delta, 1024)[2]
    p.used_streams.clear()
    reference(p, 1, s.eps, s.delta, s.max_groups, s.start)
    assert mean_greedy(p, s).certified and ratio_greedy(p, s).certified and saturation_search(p, s).certified
    assert single_lens_select(p, 0, 1, 1, s.eps, s.delta, s.max_groups, purpose=20)[2]


def test_ratio_greedy_ends_when_its_picks_surely_miss_the_goal(spark):
    """Three lenses of isolated nodes: the smallest ratio stays 0 until all are served, and equal gains go to the first lens."""
    from fairseed.plans.baselines import ratio_greedy

    nothing = np.zeros(0, np.int64)
    a = R.Arrays(Csr(np.arange(12), nothing, nothing, nothing, nothing), np.arange(3), np.zeros(3, np.int64), np.array([6, 3, 3]), np.full(3, 1_000_000), np.array([0, 6, 9, 12]), np.arange(12), [0, 1, 2])
    p = Problem(spark, None, None, arrays=a)
    p.refs = {0: 0.001, 1: 1.0, 2: 1.0}
    r = ratio_greedy(p, Settings(1, 0.3))
    assert sorted(r.seeds) == [0, 1, 2, 3, 4] and not r.certified and r.groups <= 2 * 4096


def test_selection_takes_few_bytes_for_each_entry():
    """The most common node is in most sets, whose entries are read when it is picked."""
    import tracemalloc

    n, sets = 4_000, 60_000
    nothing = np.zeros(0, np.int64)
    a = R.Arrays(Csr(np.arange(n), nothing, nothing, nothing, nothing), np.zeros(4, np.int64), np.arange(4), np.full(4, 1000), np.full(4, 30_000), np.arange(5) * 1000, np.arange(n), [0])
    rng = np.random.default_rng(2)
    own = np.repeat(np.arange(sets), rng.integers(1, 100, sets))
    own, node = np.divmod(np.unique(own * n + (rng.random(len(own)) ** 4 * n).astype(np.int64)), n)
    at, node = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=sets))]), node.astype(np.int32)
    sets_ = P.ArraySets(a, np.tile(np.arange(4, dtype=np.int32), sets // 4), at, node, np.zeros(sets, bool), sets // 4)
    tracemalloc.start()
    g = sets_.greedy(5, P.Objective("lens"), k=5)
    value = sets_.value(g.picks)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert g.picks[0] == np.bincount(node, sets_.w[sets_.comm][own], n).argmax()
    assert np.allclose(value, g.values[-1]) and peak < 42 * len(node)


def test_groupings_share_the_edges_at_hand(spark, monkeypatch):
    """With both directions given, votes and groupings come out as without, and nothing makes them anew."""
    g, _ = toy(spark)
    truth = spark.createDataFrame([(v, v % 3) for v in range(0, 24, 2)] + [(4, 0)], "node_id long, comm_id long")
    near = G.cut(G.symmetrize(g.edges))

    def made(**kw):
        own = L.vote(g.edges, g.nodes, truth, **kw)
        lenses = L.family(own, g.edges, g.nodes, 3, 24, **kw)
        return keyed(own.collect()), keyed(lenses.members.collect()), keyed(lenses.comms.collect())

    want = made()
    assert len(want[0]) == 24

    def refused(edges):
        raise AssertionError("made anew")

    monkeypatch.setattr(L, "symmetrize", refused)
    assert made(near=near) == want


def test_alike_in_edges_are_tossed_by_one_number_of_their_node():
    """Searches find what they find by a number for each edge; edges that differ, or never pass, are told apart."""
    rng = np.random.default_rng(7)
    n, m = 300, 2400
    src, dst = rng.integers(0, n, m).astype(np.int32), rng.integers(0, n - 20, m).astype(np.int32)
    key, root = absorb_np(np.full(500, base(9), np.int64), np.arange(500)), rng.integers(0, n, 500)
    mixed = rng.integers(1, 9, m)
    for num, den, alike in ((np.ones(m, np.int64), np.bincount(dst, minlength=n)[dst], True), (np.ones(m, np.int64), mixed, False), (np.zeros(m, np.int64), np.full(m, 2), False), (np.full(m, 3), np.full(m, 3), True)):
        csr = Csr(np.arange(n) * 2, src, dst, num, den)
        assert (csr.even is not None) == alike
        got = csr.backward(key[:60] if num[0] == 3 else key, root[:60] if num[0] == 3 else root)
        csr._even = None
        want = csr.backward(key[:60] if num[0] == 3 else key, root[:60] if num[0] == 3 else root)
        assert all((x == y).all() and len(x) == len(y) for x, y in zip(got, want, strict=True))
