"""The experiment workloads: every method on every setting of a sweep. A query covers one graph, of larger ones one setting.

Rows hold the robust score of all seeds and of the first k, seconds, groups and stored node entries, so that one run gives
the figures of quality, time and samples. Searches have no limit of groups but the caps of the theory.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.plans import experiments as X
from fairseed.plans.search import Settings

RUNS = 200
#: Lenses of each graph; four where the published graph has four.
GRAPHS = {"parts": 3, "customers": 3, "trade": 4, "users": 4, "docs": 3, "pages": 3}
KS, ERRORS, COUNTS, EXPONENTS = (3, 6, 9, 12), (0.01, 0.05, 0.1), (2, 3, 4, 5, 6), (7, 8, 9, 10, 11, 12)


def _s(k, eps=0.1):
    return Settings(k, eps)


def _graph(name, count, settings):
    def run(spark, d):
        return X.sweep(spark, {name: X.family_problem(spark, d, name, count)}, settings, runs=RUNS)

    return run


for _n, _l in GRAPHS.items():
    if _n in ("parts", "trade"):  # a query for each setting, which ends in a minute or two
        for _k in KS:
            query(name=f"exp_k_{_n}_{_k}")(_graph(_n, _l, [_s(_k)]))
    else:
        query(name=f"exp_k_{_n}")(_graph(_n, _l, [_s(k) for k in KS]))
for _n in ("customers", "users"):
    query(name=f"exp_eps_{_n}")(_graph(_n, GRAPHS[_n], [_s(6, e) for e in ERRORS]))


for _n in ("users", "pages"):
    for _l in COUNTS:
        query(name=f"exp_l_{_n}_{_l}")(_graph(_n, _l, [_s(6)]))


def _planted(exponent, counts, settings):
    def run(spark, d):
        return X.sweep(spark, {f"planted_{exponent}_{n}": X.planted_problem(spark, d, exponent, n) for n in counts}, settings, runs=RUNS)

    return run


for _e in EXPONENTS:
    query(name=f"exp_synth_k_{_e}")(_planted(_e, (3,), [_s(k) for k in (4, 8)]))
query(name="exp_synth_eps")(_planted(9, (3,), [_s(4, e) for e in ERRORS]))
for _l in COUNTS:
    query(name=f"exp_synth_l_{_l}")(_planted(8, (_l,), [_s(4)]))


@query()
def exp_random_lens(spark, d):
    """Control: under lenses without meaning the methods come out alike."""
    from fairseed.operators import lenses as L
    from fairseed.operators.graphs import Graph, graph, node_table
    from fairseed.plans.search import Problem
    from fairseed.sources.tables import cut

    g = graph(spark, d, "customers")
    g = Graph(cut(node_table(spark, d, "customers")), cut(g.edges))
    lenses = L.build({0: L.random(g.nodes, 4, 1), 1: L.random(g.nodes, 4, 2)}, g.nodes.count())
    lenses = L.Lenses(cut(lenses.members), cut(lenses.comms))
    return X.sweep(spark, {"random": (Problem(spark, g, lenses), g, lenses)}, [_s(3)], runs=RUNS)


@query()
def exp_repeats(spark, d):
    """The spread of scores over independent runs: other weights, samples and simulations each time."""
    rows = []
    for r in range(3):
        rows += X.compare(spark, "users", X.family_problem(spark, d, "users", 3, 42 + r), [_s(6)], ("saturation", "base_mean_flat"), 1000, r)
    return spark.createDataFrame(rows, X.SWEEP).groupBy("graph", "method").agg(F.count("*").alias("repeats"), F.avg("rho").alias("rho"), F.stddev("rho").alias("spread"))
