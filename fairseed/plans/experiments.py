"""Sweeps over budgets, errors and lenses: one row for each graph, method and setting."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.operators.graphs import Graph, graph, node_table, symmetrize, weights
from fairseed.operators.lenses import Lenses, attributes, build, family, inverse, union, vote
from fairseed.operators.select import degree_seeds, random_seeds
from fairseed.plans.baselines import best_lens, mean_greedy, ratio_greedy
from fairseed.plans.search import Problem, Result, Settings, measure, reference, saturation_search
from fairseed.sources.planted import planted_on
from fairseed.sources.tables import cut, load

METHODS = ("saturation", "base_ratio_greedy", "base_best_lens", "base_mean_flat", "base_mean_alpha")
#: Graphs whose attributes have nothing to do with their edges.
NO_TRUTH = ("vecs", "pages")
SWEEP = "graph string, method string, k int, eps double, l int, repeat int, rho double, rho_k double, seconds double, groups bigint, stored_nodes bigint, certified boolean"


def attribute_problem(spark: SparkSession, d: str, name: str, inverses: int = 0, pick: list[int] | None = None, seed: int = 42) -> tuple[Problem, Graph, Lenses]:
    """A named graph with its attribute lenses, and inverses of the first of them."""
    g = graph(spark, d, name)
    g = Graph(cut(node_table(spark, d, name, g.edges)), cut(g.edges))
    groups = attributes(spark, d, name)
    groups = {k: v for k, v in groups.items() if pick is None or k in pick}
    base = build(groups, g.nodes.count(), seed)
    both = union(base, *[inverse(base, k, k + 10, seed) for k in sorted(groups)[:inverses]])
    lenses = Lenses(cut(both.members), cut(both.comms))
    return Problem(spark, g, lenses, seed), g, lenses


def run_method(p: Problem, g: Graph, lenses: Lenses, s: Settings, method: str) -> Result:
    if method == "saturation":
        return saturation_search(p, s)
    if method == "base_ratio_greedy":
        return ratio_greedy(p, s)
    if method == "base_best_lens":
        return best_lens(p, s, g.nodes, lenses)
    if method in ("base_mean_flat", "base_mean_alpha"):
        return mean_greedy(p, s, method.rpartition("_")[2])
    if method == "random":
        return Result([r["node_id"] for r in random_seeds(g.nodes, s.size(len(p.lenses)), p.seed).collect()])
    if method == "degree":
        return Result([r["node_id"] for r in degree_seeds(g.edges, s.size(len(p.lenses))).collect()])
    raise ValueError(method)


def family_problem(spark: SparkSession, d: str, name: str, count: int, seed: int = 42) -> tuple[Problem, Graph, Lenses]:
    """A named graph with a family of ``count`` lenses: with the graph's first attribute as true grouping where it has one
    that goes with its edges, else detected groupings only."""
    g = graph(spark, d, name)
    g = Graph(cut(node_table(spark, d, name, g.edges)), cut(g.edges))
    near = cut(symmetrize(g.edges))
    truth = None if name in NO_TRUTH else cut(vote(g.edges, g.nodes, attributes(spark, d, name)[0], near=near))
    lenses = family(truth, g.edges, g.nodes, count, g.nodes.count(), seed, near=near)
    lenses = Lenses(cut(lenses.members), cut(lenses.comms))
    return Problem(spark, g, lenses, seed), g, lenses


def planted_problem(spark: SparkSession, d: str, exponent: int, count: int, seed: int = 42) -> tuple[Problem, Graph, Lenses]:
    """A graph with planted communities of 2**exponent classes of the order lines, with a family of ``count`` lenses around the
    planted grouping."""
    pairs, truth = planted_on(load(spark, d, "lineitem").select(F.col("l_orderkey") * 8 + F.col("l_linenumber") + F.col("l_partkey")), exponent)
    nodes = cut(spark.range(1 << exponent).select(F.col("id").alias("node_id")))
    g = Graph(nodes, cut(weights(pairs)))
    lenses = family(truth, g.edges, nodes, count, 1 << exponent, seed)
    lenses = Lenses(cut(lenses.members), cut(lenses.comms))
    return Problem(spark, g, lenses, seed), g, lenses


def compare(spark: SparkSession, label: str, problem: tuple[Problem, Graph, Lenses], settings: list[Settings], methods=METHODS, runs: int = 300, repeat: int = 0) -> list[tuple]:
    """All methods on all settings of a problem, rows of SWEEP; references are not part of the time."""
    p, g, lenses = problem
    rows = []
    for s in settings:
        p.used_streams.clear()  # settings share their random streams, so that they differ by the setting only
        p.refs = {}
        reference(p, s.k, 0.1, s.delta, s.max_groups, s.start)
        for m in methods:
            p.used_streams.clear()
            r = run_method(p, g, lenses, s, m)
            rho = measure(p, g.nodes, lenses, r.seeds, runs)[0]
            rho_k = measure(p, g.nodes, lenses, r.seeds[: s.k], runs)[0]
            rows.append((label, m, s.k, s.eps, len(p.lenses), repeat, float(rho), float(rho_k), float(r.seconds), int(r.groups), int(r.stored), bool(r.certified)))
    return rows


def sweep(spark: SparkSession, problems: dict[str, tuple[Problem, Graph, Lenses]], settings: list[Settings], methods=METHODS, runs: int = 300, repeat: int = 0) -> DataFrame:
    return spark.createDataFrame([r for label, problem in problems.items() for r in compare(spark, label, problem, settings, methods, runs, repeat)], SWEEP)
