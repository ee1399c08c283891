"""Fairness objectives: community values, lens values, robust and truncated scores."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

PPM = 1_000_000
_FORMS: dict[str, Callable[[Column, Column, Column], Column]] = {}


def register(name: str, form: Callable[[Column, Column, Column], Column]) -> None:
    """Add a monotone submodular form: a function of (expected hits, community size, weight)."""
    _FORMS[name] = form


register("linear", lambda x, n, alpha: alpha * x)
register("welfare", lambda x, n, alpha: F.when(x <= 0, F.lit(0.0)).otherwise(F.pow(n, 1 - alpha) * F.pow(x, alpha)))


def value(x: Column, n: Column, alpha: Column, form: str = "linear") -> Column:
    """Fair value of a community of size ``n`` with ``x`` expected hits."""
    return _FORMS[form](x.cast("double"), n.cast("double"), alpha.cast("double"))


def alpha_of(ppm: Column) -> Column:
    return ppm.cast("double") / F.lit(float(PPM))


def sigma(hits: DataFrame, comms: DataFrame, form: str = "linear") -> DataFrame:
    """(lens_id, comm_id, x) to (lens_id, sigma): the sum of community values of each lens."""
    joined = comms.join(hits, ["lens_id", "comm_id"], "left")
    f = value(F.coalesce("x", F.lit(0.0)), F.col("n"), alpha_of(F.col("alpha_ppm")), form)
    return joined.groupBy("lens_id").agg(F.sum(f).alias("sigma"))


def touched(reach: DataFrame, members: DataFrame) -> DataFrame:
    """(i, node_id) to (i, lens_id, touched): communities with at least one active member, by realization."""
    return reach.join(members, "node_id").groupBy("i", "lens_id").agg(F.count_distinct("comm_id").alias("touched"))


def report(hits: DataFrame, comms: DataFrame) -> DataFrame:
    """(lens_id, comm_id, x) to (lens_id, communities, worst, mean, gini): how evenly shares of communities are reached."""
    share = comms.join(hits, ["lens_id", "comm_id"], "left").select("lens_id", "comm_id", (F.coalesce("x", F.lit(0.0)) / F.col("n")).alias("share"))
    lens = Window.partitionBy("lens_id")
    ranked = share.select("lens_id", "share", F.row_number().over(lens.orderBy("share", "comm_id")).alias("k"))
    m, total = F.count("*"), F.sum("share")
    gini = F.when(total == 0, 0.0).otherwise(2 * F.sum(F.col("k") * F.col("share")) / (m * total) - (m + 1) / m)
    return ranked.groupBy("lens_id").agg(m.alias("communities"), F.min("share").alias("worst"), F.avg("share").alias("mean"), gini.alias("gini"))


def rho(scores: DataFrame) -> DataFrame:
    """(lens_id, sigma, ref) to one row (rho, worst_lens): the smallest ratio of a lens to its reference."""
    r = scores.withColumn("ratio", F.col("sigma") / F.col("ref"))
    return r.agg(F.min("ratio").alias("rho"), F.min_by("lens_id", F.struct("ratio", "lens_id")).alias("worst_lens"))


def surrogate(scores: DataFrame, c: float) -> DataFrame:
    """One row (h): the sum over lenses of ratios cut off at ``c``; monotone and submodular."""
    return scores.agg(F.sum(F.least(F.col("sigma") / F.col("ref"), F.lit(float(c)))).alias("h"))


def mean_objective(hits: DataFrame, comms: DataFrame, weights: str = "flat", base: str = "reach", form: str = "linear") -> DataFrame:
    """One row (mean): weighted sum over lenses and communities of hits or of fair values."""
    joined = comms.join(hits, ["lens_id", "comm_id"], "left").withColumn("x", F.coalesce("x", F.lit(0.0)))
    alpha = alpha_of(F.col("alpha_ppm"))
    f = F.col("x") if base == "reach" else value(F.col("x"), F.col("n"), alpha, form)
    return joined.agg(F.sum((F.lit(1.0) if weights == "flat" else alpha) * f).alias("mean"))


def register_sql(spark: SparkSession) -> None:
    """Scalar functions for SQL: ``fair_value(x, n, alpha, form)`` and ``rr_coin(state, key)``."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fair_value(x DOUBLE, n DOUBLE, alpha DOUBLE, form STRING) RETURNS DOUBLE RETURN CASE WHEN form = 'linear' THEN alpha * x WHEN x <= 0 THEN 0D ELSE power(n, 1 - alpha) * power(x, alpha) END")
    m1, m2, mask = 2146121005, 739982445, (1 << 32) - 1
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION coin_first(h BIGINT) RETURNS BIGINT RETURN ((h ^ shiftright(h, 16)) * {m1}) & {mask}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION coin_second(h BIGINT) RETURNS BIGINT RETURN ((h ^ shiftright(h, 15)) * {m2}) & {mask}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION coin_last(h BIGINT) RETURNS BIGINT RETURN h ^ shiftright(h, 16)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rr_coin(state BIGINT, key BIGINT) RETURNS BIGINT RETURN coin_last(coin_second(coin_first(state ^ key)))")
