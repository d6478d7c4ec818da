"""Similarity measures of bit vectors, from the common ones and the ones of each side."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import Threshold


def union_ones(inter: Column, a: Column, b: Column) -> Column:
    return (a + b - inter).cast("int")


def tanimoto(inter: Column, uni: Column, empty_score: float = 1.0) -> Column:
    """Common ones over ones in either; two empty vectors score ``empty_score``."""
    return F.when(uni == 0, F.lit(float(empty_score))).otherwise(inter / uni)


def at_least(num: Column, den: Column, t: Threshold) -> Column:
    """num / den >= t without a division."""
    return num.cast("long") * F.lit(t.den) >= den.cast("long") * F.lit(t.num)


def reaches(inter: Column, sides: Column, t: Threshold) -> Column:
    """inter / (sides - inter) >= t, where ``sides`` is the ones of both vectors together.

    inter * den >= (sides - inter) * num is inter * (num + den) >= sides * num: the common ones stand
    once in the test, which keeps the generated code of a pair short.
    """
    return inter.cast("long") * F.lit(t.num + t.den) >= sides.cast("long") * F.lit(t.num)


def dice(c: Column, a: Column, b: Column) -> Column:
    return F.try_divide(2 * c, a + b)


def tversky(c: Column, a: Column, b: Column, alpha: float = 1.0, beta: float = 1.0) -> Column:
    """alpha = beta = 1 is Tanimoto, 1/2 each is Dice, (1, 0) the share of the query that is contained."""
    return F.try_divide(c.cast("double"), c + alpha * (a - c) + beta * (b - c))


def kulczynski(c: Column, a: Column, b: Column) -> Column:
    return F.lit(0.5) * (F.try_divide(c.cast("double"), a) + F.try_divide(c.cast("double"), b))


def pearson(c: Column, a: Column, b: Column, m: int) -> Column:
    m_, a_, b_ = F.lit(float(m)), a.cast("double"), b.cast("double")
    return F.try_divide(m_ * c - a_ * b_, F.sqrt(a_ * (m_ - a_) * b_ * (m_ - b_)))


#: name -> function of (common, query ones, stored ones, m); all grow with the common ones.
MEASURES = {
    "tanimoto": lambda c, a, b, m: F.try_divide(c.cast("double"), a + b - c),
    "dice": lambda c, a, b, m: dice(c.cast("double"), a, b),
    "kulczynski": lambda c, a, b, m: kulczynski(c, a, b),
    "pearson": lambda c, a, b, m: pearson(c, a, b, m),
    "containment": lambda c, a, b, m: tversky(c, a, b, 1.0, 0.0),
}


def tversky_measure(alpha: float, beta: float):
    """Tversky with free weights of what only the query and only the stored side has, as a measure."""
    if alpha < 0 or beta < 0:
        raise ValueError("alpha and beta are not negative")
    return lambda c, a, b, m: tversky(c, a, b, alpha, beta)
