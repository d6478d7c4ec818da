"""Range search: full-length scores, but only where the number of ones can qualify."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SlicePlan
from ..functions import bounds, similarity
from . import blocks
from .common import answer, both_ones, check_threshold, exact_parts, in_blocks, one_by_one, ones_of, with_query


def pruned(db: DataFrame, ones: list[int]) -> DataFrame:
    """Literal filters on ones (row groups) and on the partition column where there is one (directories).

    Dynamic pruning is not relied on: it needs a filter on the broadcast side, which queries rarely have.
    """
    if "ones_bucket" in db.columns:
        step = bucket_width(db)
        if step:
            db = db.where(F.col("ones_bucket").isin(sorted({o // step for o in ones})))
    return db.where(F.col("ones").isin(ones)) if ones else db.where(F.lit(False))


def bucket_width(db: DataFrame) -> int | None:
    """Width of ones_bucket, kept in the column's metadata by ``index.open``."""
    return db.schema["ones_bucket"].metadata.get("width")


def candidates(db: DataFrame, queries: DataFrame, t, m: int, query_ones: dict[int, int] | None = None) -> DataFrame:
    """Pairs inside the bounds, by an equi-join on ones with the expanded queries."""
    ones = bounds.compatible(ones_of(queries) if query_ones is None else query_ones, t, m)
    expanded = bounds.expand(queries, t, m, out="q_match")
    return pruned(db, ones).join(F.broadcast(expanded), F.col("ones") == F.col("q_match")).drop("q_match")


def search(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, join: str = "blocks") -> DataFrame:
    """``join='equi'`` joins on ones with the expanded queries, ``'theta'`` states the bounds as a condition (checks of the block loop)."""
    t = check_threshold(t)
    if join == "blocks":
        return answer(blocks.search(db, queries, t, plan, pruned, whole=True), empty_score)
    seen = ones_of(queries)

    def block(qs: DataFrame) -> DataFrame:
        if join == "theta":
            pairs = db.join(F.broadcast(qs), bounds.predicate(F.col("q_ones"), F.col("ones"), t))
        else:
            pairs = candidates(db, qs, t, plan.m, seen)
        inter, uni = exact_parts(plan)
        return answer(pairs.where(similarity.reaches(inter, both_ones(), t)).select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    return in_blocks(queries, block, size=sum(seen.values()))


def search_each(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, engine: str = "blocks") -> DataFrame:
    """One query at a time within one job. ``engine='jobs'``: each its own job, its literal bounds become partition and row-group filters."""
    t = check_threshold(t)
    if engine == "blocks":
        return answer(blocks.search_each(db, queries, t, plan, pruned, whole=True), empty_score)

    def one(q) -> DataFrame:
        low, high = bounds.lower_value(q.q_ones, t), min(plan.m, bounds.upper_value(q.q_ones, t))
        inter, uni = exact_parts(plan)
        hits = with_query(pruned(db, list(range(low, high + 1))), q, queries).where(similarity.reaches(inter, both_ones(), t))
        return answer(hits.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    found = one_by_one(queries, one)
    return search(db, queries, t, plan, empty_score) if found is None else found
