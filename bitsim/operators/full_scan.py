"""Full scan: every stored fingerprint is scored against every query."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SlicePlan, Threshold
from ..functions import similarity
from . import blocks
from .common import answer, both_ones, exact_parts, in_blocks, one_by_one, with_query


def search(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, engine: str = "blocks") -> DataFrame:
    """The database is read once; each row meets all queries of a block. t = 0 returns all pairs.

    ``engine='sql'`` states it as a nested-loop join (the check of the block loop).
    """
    t = Threshold.parse(t)
    if engine == "blocks":
        return answer(blocks.search(db, queries, t, plan, whole=True), empty_score)

    def block(qs: DataFrame) -> DataFrame:
        inter, uni = exact_parts(plan)
        pairs = db.crossJoin(F.broadcast(qs)).where(similarity.reaches(inter, both_ones(), t))
        return answer(pairs.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    return in_blocks(queries, block)


def search_each(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, engine: str = "blocks") -> DataFrame:
    """One query at a time over all rows: a task goes through its rows once for each.

    ``engine='jobs'``: one pass over the database for each query (the baseline that re-reads), one literal query, one job at a time.
    """
    t = Threshold.parse(t)
    if engine == "blocks":
        return answer(blocks.search_each(db, queries, t, plan, whole=True), empty_score)

    def one(q) -> DataFrame:
        inter, uni = exact_parts(plan)
        hits = with_query(db, q, queries).where(similarity.reaches(inter, both_ones(), t))
        return answer(hits.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    found = one_by_one(queries, one)
    return search(db, queries, t, plan, empty_score) if found is None else found
