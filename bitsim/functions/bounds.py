"""Bounds on the number of ones that a threshold implies, in integers only."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import Threshold


def lower_value(ones: int, t: Threshold) -> int:
    return -(-ones * t.num // t.den)


def upper_value(ones: int, t: Threshold) -> int:
    return int(Fraction(ones * t.den, t.num).__floor__())


def lower(ones: Column, t: Threshold) -> Column:
    """ceil(ones * t); ``div`` truncates, so the ceiling is taken by adding den - 1 first."""
    scaled = ones.cast("long") * F.lit(t.num) + F.lit(t.den - 1)
    return _div(scaled, t.den)


def upper(ones: Column, t: Threshold) -> Column:
    """floor(ones / t)."""
    return _div(ones.cast("long") * F.lit(t.den), t.num)


def _div(a: Column, b: int) -> Column:
    """Integer quotient of non-negative integers: the remainder is taken off first, so the division is exact."""
    return ((a - F.pmod(a, F.lit(b).cast("long"))) / F.lit(b)).cast("int")


def predicate(query_ones: Column, ones: Column, t: Threshold) -> Column:
    return ones.between(lower(query_ones, t), upper(query_ones, t))


def expand(queries: DataFrame, t: Threshold, m: int, ones: str = "q_ones", out: str = "ones") -> DataFrame:
    """One row for each number of ones a query can match: the range predicate as an equi-join key."""
    low, high = lower(F.col(ones), t), F.least(upper(F.col(ones), t), F.lit(m))
    return queries.withColumn(out, F.explode(F.sequence(low, F.greatest(low, high))))


def compatible(query_ones, t: Threshold, m: int) -> list[int]:
    """All numbers of ones that queries with these numbers can match: at most m + 1 integers for a literal IN filter."""
    return sorted({o for q in query_ones for o in range(lower_value(q, t), min(m, upper_value(q, t)) + 1)})


#: Share of a bound that is given away, so that rounding of doubles never costs an answer.
SLACK = 1e-9


def measure_range(name: str, ones: Column, t: float, m: int, alpha: float = 1.0, beta: float = 1.0) -> tuple[Column, Column]:
    """Numbers of ones b that can reach ``t`` with a query of ``a`` ones: the measure at its best, all of the smaller side common.

    Dice 2c / (a + b); Tversky c / (c + alpha (a - c) + beta (b - c)), of which Tanimoto and containment are cases;
    Kulczynski (c / a + c / b) / 2; Pearson at c = min(a, b) is the root of b (m - a) / (a (m - b)) or its inverse.
    """
    if not 0 < t <= 1:
        return F.lit(0), F.lit(m)
    a, top, one = ones.cast("double"), F.lit(float(m)), 1.0
    if name == "dice":
        low, high = a * (t / (2 - t)), a * ((2 - t) / t)
    elif name == "kulczynski":
        low, high = (a * (2 * t - 1), a / (2 * t - 1)) if t > 0.5 else (F.lit(0.0), top)
    elif name == "pearson":
        low, high = F.try_divide(a * (t * t * m), (top - a) + a * (t * t)), F.try_divide(a * m, a + (top - a) * (t * t))
    else:
        alpha, beta = {"tanimoto": (1.0, 1.0), "containment": (1.0, 0.0)}.get(name, (alpha, beta))
        low = a * (t * alpha / (one - t + t * alpha)) if alpha else F.lit(0.0)
        high = a * (one + (one - t) / (t * beta)) if beta else top
    low = F.coalesce(F.floor(low * (1 - SLACK)), F.lit(0)).cast("int")
    return F.greatest(low, F.lit(0)), F.least(F.coalesce(F.ceil(high * (1 + SLACK)), F.lit(m)).cast("int"), F.lit(m))
