"""Certified bounds and sample budgets; plain numbers, also as Spark columns where a query needs them.

Bounds treat a sample as a number in [0, 1]. With ``scale='unit'`` a coverage is divided by the largest value
of a sample first and multiplied back after; ``'printed'`` leaves coverages as they are.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

ONE_MINUS_1_E = 1 - 1 / math.e


def lower(lam: float, theta: float, delta: float, width: float = 1.0) -> float:
    """Lower bound of a mean from the coverage ``lam`` of ``theta`` samples; holds with probability 1 - delta."""
    a, lam = math.log(1 / delta), lam / width
    root = math.sqrt(lam + 2 * a / 9) - math.sqrt(a / 2)
    # the square of a negative root would be no lower bound
    return max(0.0, (root * root if root > 0 else 0.0) - a / 18) / theta * width


def upper(lam: float, theta: float, delta: float, width: float = 1.0) -> float:
    a, lam = math.log(1 / delta), lam / width
    return (math.sqrt(lam + a / 2) + math.sqrt(a / 2)) ** 2 / theta * width


def lower_column(lam: Column, theta: Column, delta: Column) -> Column:
    a = F.ln(1 / delta)
    root = F.greatest(F.sqrt(lam + 2 * a / 9) - F.sqrt(a / 2), F.lit(0.0))
    return F.greatest(F.lit(0.0), root * root - a / 18) / theta


def upper_column(lam: Column, theta: Column, delta: Column) -> Column:
    a = F.ln(1 / delta)
    return F.pow(F.sqrt(lam + a / 2) + F.sqrt(a / 2), F.lit(2.0)) / theta


def cut_sum(values: list[float], refs: list[float], c: float) -> float:
    """Sum over lenses of ratios cut off at c: bounds of the surrogate from bounds of the lenses."""
    return sum(min(v / d, c) for v, d in zip(values, refs, strict=True))


def log_choose(n: float, k: float) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) if 0 <= k <= n else 0.0


def saturated(k: int, lenses: int, eps: float) -> int:
    """Seeds that the saturation method may use."""
    return math.ceil(k * math.log(6 * lenses / eps))


def rounds(eps: float) -> int:
    """Bisection rounds at most: each leaves five sixths of the interval."""
    return max(1, math.ceil(math.log(eps) / math.log(5 / 6)))


@dataclass(frozen=True)
class Floors:
    """What the caps divide by: bounds of lens values (as shares of the widths) and of the surrogate."""

    sigma_min: float
    sigma_max: float
    h_min: float


def floors(own, refs, width, eps: float, c: float) -> Floors:
    """Floors from the lens values ``own`` of a size-k set when nothing spreads.

    Over the lenses the smallest floor is taken, which makes the caps larger and safe for every lens. No lens is worth less
    than ``own``, so a reference below it, as few samples may give, does not lower the largest value."""
    low = min(max(v, d * eps / ONE_MINUS_1_E) / w for v, d, w in zip(own, refs, width, strict=True))
    alone = sum(min(v / d, c) for v, d in zip(own, refs, strict=True))
    return Floors(float(low), float(max(max(v, d) / w for v, d, w in zip(own, refs, width, strict=True))), float(min(c * len(refs), max(alone, eps * len(refs) / ONE_MINUS_1_E))))


@dataclass(frozen=True)
class Split:
    """Error and failure shares of one threshold's solution."""

    eps0: float
    delta0: float
    e1: float
    e3: float
    d1: float
    d2: float


def split(lenses: int, eps: float, delta: float, h_min: float) -> Split:
    eps0, delta0 = eps / (6 * lenses), delta / rounds(eps)
    return Split(eps0, delta0, eps0 * h_min / (4 * lenses), eps0 / 4, delta0 / 4, delta0 / 4)


def theta_anchor(n: int, k: int, lenses: int, e1: float, d1: float, smax: float, smin: float) -> float:
    """Groups that suffice for the anchor phase."""
    a = math.log(6 * lenses / d1)
    s = math.sqrt(2 * a) + math.sqrt((log_choose(n, k) + a) * (2 + 2 * e1 / 3) * smax / smin)
    return 2 * s * s / (e1 * e1 * smin)


def theta_completion(n: int, b: int, size: int, k: int, lenses: int, e2: float, d2: float, smax: float, smin: float) -> float:
    """Groups that suffice for the completion phase after b anchors."""
    a, beta = math.log(9 * lenses / d2), size / k
    s = math.sqrt(a) + math.sqrt((2 * beta + 2 * e2 / 3) * (log_choose(n - b, size - b) + a))
    return 2 * smax * s * s / (e2 * e2 * smin * smin)


def first_theta(d: float) -> int:
    return max(1, math.ceil(3 * math.log(1 / d)))


def anchor_goal(a: int, k: int, e3: float) -> float:
    return 1 - (1 - 1 / k) ** a - e3


def completion_goal(beta: float, eps0: float) -> float:
    return 1 - math.exp(-beta) - eps0


def outer_goal(c: float, lenses: int, eps: float) -> float:
    return c * (lenses - eps / 3)


def stopping_total(r: float, d: float) -> float:
    """Total of samples in [0, 1] that the sequential rule waits for, for relative error r with probability 1 - d."""
    return 1 + (1 + r) * 4 * (math.e - 2) * math.log(2 / d) / (r * r)


def worst_case_cost(eps: float, communities: int, m: int, n: int, smax: float, smin: float, h_min: float, beta: float, k: int, delta0: float, eps0: float) -> float:
    """Expected operations up to a constant; only reported."""
    return math.log(1 / eps) * communities * m * n * smax * beta * (k * math.log(n) + math.log(1 / delta0)) / (h_min * smin * eps0) ** 2
