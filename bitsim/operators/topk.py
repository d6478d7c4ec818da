"""Nearest neighbours: the n best rows of each query, with a threshold that rises as rows are found."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import SlicePlan
from . import blocks
from .common import answer


def rank(answers: DataFrame, n: int) -> DataFrame:
    order = Window.partitionBy("qid").orderBy(F.col("score").desc(), "fp_id")
    return answers.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= n)


def search(db: DataFrame, queries: DataFrame, n: int, plan: SlicePlan, empty_score: float = 1.0) -> DataFrame:
    """(qid, fp_id, inter, uni, score, rank): one pass of the chain, whose threshold for a query is the score of the n-th
    best row a task has seen; each task sends at most n rows a query, and those are ranked. Ties go to the smaller id."""
    return rank(answer(blocks.top(db, queries, n, plan), empty_score), n)
