"""Sliced chain search: slice by slice, an upper bound of the score decides who goes on.

After slice i the first i slices are exact and the others optimistic: as many common ones as the smaller
count allows, over as few ones in either as the larger. The bound never rises along the chain, so what is
dropped could not have been an answer.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import SlicePlan, Threshold
from ..functions import bits, bounds, similarity
from ..functions.bits import total
from . import blocks
from .common import answer, both_ones, check_threshold, exact_parts, in_blocks, one_by_one, ones_of, with_query
from .range_search import candidates, pruned


def slice_common(plan: SlicePlan, j: int) -> Column:
    words = plan.word_columns[j]
    return bits.common_ones([f"q_{c}" for c in words], words)


def rest(plan: SlicePlan, i: int) -> tuple[Column, Column]:
    """(sum of smaller counts, sum of larger counts) over the slices after the i-th."""
    pairs = [(F.col(f"q_{c}"), F.col(c)) for c in plan.counts[i:]]
    if not pairs:
        return F.lit(0), F.lit(0)
    return total([F.least(a, b) for a, b in pairs]), total([F.greatest(a, b) for a, b in pairs])


def partial(plan: SlicePlan, i: int) -> tuple[Column, Column]:
    """(numerator, denominator) of the bound after i slices; i = 0 uses the counts alone, i = k is the score."""
    low, high = rest(plan, i)
    if i == 0:
        return low, high
    inter = total([slice_common(plan, j) for j in range(i)])
    sides = total([F.col(f"q_{c}") + F.col(c) for c in plan.counts[:i]])
    return inter + low, sides - inter + high


def most_common(plan: SlicePlan, i: int) -> Column:
    """Upper bound of the common ones after i slices: the bound's numerator."""
    low, _ = rest(plan, i)
    exact = [slice_common(plan, j) for j in range(i)]
    return total(exact + ([low] if i < plan.k else []))


def keeps(plan: SlicePlan, i: int, t: Threshold) -> Column:
    """Bound after i slices >= t. Smaller and larger counts add up to both sides' ones, so the bound's
    denominator is the ones of both vectors less its numerator, and one comparison decides."""
    return similarity.reaches(most_common(plan, i), both_ones(), t)


def condition(plan: SlicePlan, t: Threshold, prefilter: bool = False) -> Column:
    """S_1 >= t and ... and S_k >= t as nested CASE: a later slice is evaluated for survivors only."""
    out = keeps(plan, plan.k, t)
    for i in range(plan.k - 1, 0 if not prefilter else -1, -1):
        out = F.when(keeps(plan, i, t), out).otherwise(F.lit(False))
    return out


def search(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, prefilter_tier2: bool = False, engine: str = "blocks", limit_per_query: int | None = None) -> DataFrame:
    """Wide layout: all slices stand in one row; each pair stops at the first slice that fails.

    ``engine='sql'`` states the chain as a join condition (the check of the block loop). ``limit_per_query``
    returns the best so many answers of each query only, for thresholds whose answers are too many to use.
    """
    t = check_threshold(t)
    if limit_per_query is not None:
        order = Window.partitionBy("qid").orderBy(F.col("score").desc(), "fp_id")
        found = search(db, queries, t, plan, empty_score, prefilter_tier2, engine)
        return found.withColumn("place", F.row_number().over(order)).where(F.col("place") <= limit_per_query).drop("place")
    if engine == "blocks":
        return answer(blocks.search(db, queries, t, plan, pruned, prefilter=prefilter_tier2), empty_score)
    seen = ones_of(queries)

    def block(qs: DataFrame) -> DataFrame:
        pairs = candidates(db, qs, t, plan.m, seen).where(condition(plan, t, prefilter_tier2))
        inter, uni = exact_parts(plan)
        return answer(pairs.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    return in_blocks(queries, block, size=sum(seen.values()))


def search_split(slices: list[DataFrame], queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, hint: str | None = None) -> DataFrame:
    """Split layout: slice i + 1 is another table, joined with the survivors of slice i only.

    ``slices[0]`` carries tier 2 (ones, c1..ck) beside its words; the others carry (fp_id, ones, words).
    Only ids and running sums travel between slices; the queries' words are joined again by broadcast.
    """
    t = check_threshold(t)
    seen = ones_of(queries)

    def block(qs: DataFrame) -> DataFrame:
        inter = slice_common(plan, 0)
        alive = candidates(slices[0], qs, t, plan.m, seen).where(keeps(plan, 1, t))
        counts = [c for i, c in enumerate(plan.counts) if i >= 1]
        alive = alive.select("qid", "fp_id", "ones", inter.alias("inter"), (F.col("q_c1") + F.col("c1") - inter).alias("uni"), *counts)
        ones = bounds.compatible(seen, t, plan.m)
        for j in range(1, plan.k):
            words = plan.word_columns[j]
            own = pruned(slices[j], ones).select(F.col("fp_id").alias("id_r"), F.col("ones").alias("ones_r"), *words)
            if hint:
                own = own.hint(hint)
            met = alive.join(own, (F.col("fp_id") == F.col("id_r")) & (F.col("ones") == F.col("ones_r"))).drop("id_r", "ones_r")
            query_side = qs.select("qid", *(f"q_{c}" for c in [*plan.counts[j:], *words]))
            met = met.join(F.broadcast(query_side), "qid")
            common = slice_common(plan, j)
            num = F.col("inter") + common
            den = F.col("uni") + F.col(f"q_{plan.counts[j]}") + F.col(plan.counts[j]) - common
            met = met.select("qid", "fp_id", "ones", num.alias("inter"), den.alias("uni"), *(x for c in plan.counts[j + 1 :] for x in (c, f"q_{c}")))
            low, high = rest(plan, j + 1)
            alive = met.where(similarity.at_least(F.col("inter") + low, F.col("uni") + high, t)).select("qid", "fp_id", "ones", "inter", "uni", *plan.counts[j + 1 :])
        return answer(alive, empty_score)

    return in_blocks(queries, block, size=sum(seen.values()))


def search_each(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, empty_score: float = 1.0, engine: str = "blocks") -> DataFrame:
    """Queries one at a time within one job. ``engine='jobs'``: each its own job, with literal bounds and words."""
    t = check_threshold(t)
    if engine == "blocks":
        return answer(blocks.search_each(db, queries, t, plan, pruned), empty_score)

    def one(q) -> DataFrame:
        low, high = bounds.lower_value(q.q_ones, t), min(plan.m, bounds.upper_value(q.q_ones, t))
        inter, uni = exact_parts(plan)
        hits = with_query(pruned(db, list(range(low, high + 1))), q, queries).where(condition(plan, t))
        return answer(hits.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)

    found = one_by_one(queries, one)
    return search(db, queries, t, plan, empty_score) if found is None else found


def measure_bound(plan: SlicePlan, i: int, measure) -> Column:
    """Upper bound of another measure after i slices: at fixed counts it grows with the common ones."""
    low, _ = rest(plan, i)
    inter = total([slice_common(plan, j) for j in range(i)]) if i else F.lit(0)
    return measure(inter + low, F.col("q_ones"), F.col("ones"), plan.m)


def search_measure(db: DataFrame, queries: DataFrame, t: float, plan: SlicePlan, measure, name: str | None = None, alpha: float = 1.0, beta: float = 1.0) -> DataFrame:
    """Chain over any measure that grows with the common ones.

    With ``name`` (a key of ``MEASURES``, or ``tversky`` with ``alpha`` and ``beta``) its range of ones is an
    equi-join on the expanded queries, as in the range search; without, the counts alone prune.
    """

    def block(qs: DataFrame) -> DataFrame:
        keep = measure_bound(plan, plan.k, measure) >= t
        for i in range(plan.k - 1, -1, -1):
            keep = F.when(measure_bound(plan, i, measure) >= t - 1e-12, keep).otherwise(F.lit(False))
        inter, uni = exact_parts(plan)
        if name is None:
            pairs = db.crossJoin(F.broadcast(qs)).where(keep)
        else:
            low, high = bounds.measure_range(name, F.col("q_ones"), t, plan.m, alpha, beta)
            asked = qs.withColumn("q_match", F.explode(F.sequence(low, F.greatest(low, high))))
            pairs = db.join(F.broadcast(asked), F.col("ones") == F.col("q_match")).drop("q_match").where(keep)
        return pairs.select("qid", "fp_id", inter.alias("inter"), uni.cast("int").alias("uni"), measure(inter, F.col("q_ones"), F.col("ones"), plan.m).alias("score"))

    return in_blocks(queries, block)


def search_family(db: DataFrame, queries: DataFrame, families: DataFrame, t, plan: SlicePlan) -> DataFrame:
    """Queries asked as families (qid, family): each stored fingerprint's best member and score."""
    hits = search(db, queries, t, plan).join(F.broadcast(families), "qid")
    return hits.groupBy("family", "fp_id").agg(F.max("score").alias("score"), F.max_by("qid", F.struct("score", -F.col("qid"))).alias("best_qid"))


def screen(answers: DataFrame, verify) -> DataFrame:
    """Two-stage screening: answers go on to a dearer comparison, a function of the answer table."""
    return verify(answers)
