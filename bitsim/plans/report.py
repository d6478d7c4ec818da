"""Reports over costs and answers: rollup, cube, grouping sets and pivot."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def cost_rollup(costs: DataFrame) -> DataFrame:
    """Subtotals of n over (method, t, slice)."""
    return costs.rollup("method", "t", "slice").agg(F.sum("n").alias("n"), F.grouping_id().alias("level"))


def hits_cube(hits: DataFrame) -> DataFrame:
    """Answers by every combination of (lang, source)."""
    return hits.cube("lang", "source").agg(F.count("*").alias("n"), F.avg("score").alias("mean_score"))


def hits_sets(hits: DataFrame) -> DataFrame:
    return hits.groupingSets([("lang",), ("source",), ()], "lang", "source").agg(F.count("*").alias("n"))


def speed_table(costs: DataFrame) -> DataFrame:
    """One row per threshold, one column per method."""
    return costs.groupBy("t").pivot("method").agg(F.first("cost"))
