"""Mixing sources to target weights by hash-threshold histograms (DataFrame functions only).

Sizes are word counts. Sources, ordered by code point with null last, weigh 5, 2, 1, 5, 2, 1, ... and
share the budget (all words); a source's target stops at ``max_copies`` times its size and the excess
is shared again by weight. A source takes every document ``floor(target / size)`` times and, for the
rest, the documents whose hash lies at or below its threshold once more. Thresholds come from nested
histograms: words summed by (source, hash bucket), then only the boundary bucket divided further,
until the boundary is one hash value; nothing is sorted and the choice is a filter.

The narrow rows (id, source, size, hash) are written once to the shared folder, so the passes after
the first do not read text, and a lost executor recomputes from files.

Defined results: a null or blank text has size 0 and is never taken; null sources form one source;
repeated rows (equal ids) hash alike and are taken alike; a source whose size is 0 has target 0; an
empty table gives an empty result. The threshold is the boundary hash whose running sum is nearest
to the rest (ties: the smaller), so a source misses its target by at most half of its boundary document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

WEIGHTS = (5, 2, 1)
WORD = r"[^\x20\x09-\x0D]+"
#: Bits of the hash and of a histogram level.
BITS, LEVEL = 60, 12


def text_size(text: Column) -> Column:
    """Number of words; null: 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def order_hash(key: Column) -> Column:
    """60 bits of the md5 of the id as text: the same in every engine and run."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 15), 16, 10).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_copies: int = 3) -> DataFrame:
    """(source, source_size, target): one row per source.

    Sorted by cap / weight, the sources that stop at their cap are a prefix. What is left, shared by the
    weights left, rises along that prefix and falls after it, so the final level is the largest of these.
    """
    by_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    everything = Window.partitionBy()
    ranked = by_source.withColumn("n", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    ranked = ranked.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("n") - 1, F.lit(len(weights))) + 1).cast("int")).cast("double"))
    ranked = ranked.withColumn("cap", F.col("source_size") * F.lit(float(max_copies))).withColumn("ratio", F.col("cap") / F.col("weight"))
    before = Window.orderBy("ratio", "n").rowsBetween(Window.unboundedPreceding, -1)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    weight_left = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    ranked = ranked.withColumn("level", F.try_divide(left, weight_left))
    return ranked.select("source", "source_size", F.least(F.col("cap"), F.max("level").over(everything) * F.col("weight")).alias("target"))


def _boundary(rows: DataFrame, hashed: Column, rest: str) -> DataFrame:
    """Of each source's buckets: the first whose running sum reaches ``rest``, with the sum before it."""
    sums = rows.groupBy("source", rest, "before", hashed.alias("bucket")).agg(F.sum("size").alias("words"))
    order = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
    sums = sums.withColumn("upto", F.col("before") + F.sum("words").over(order))
    hit = sums.where(F.col("upto") >= F.col(rest)).groupBy("source", rest).agg(F.min_by(F.struct("bucket", (F.col("upto") - F.col("words")).alias("before")), "bucket").alias("b"))
    return hit.select("source", rest, "b.bucket", "b.before")


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, max_copies: int = 3, keep: list[str] | None = None, salts: int = 16) -> DataFrame:
    """(id, size, source_size, target, taken) for each row, ``keep`` columns first."""
    keep = keep or []
    extra = [F.col(c).alias(f"keep_{i}") for i, c in enumerate(keep)]
    narrow = docs.select(F.col(id_col).alias("doc_key"), F.col(source_col).alias("source"), text_size(F.col(text_col)).alias("size"), order_hash(F.col(id_col)).alias("h"))
    narrow = materialise(narrow, "mix")
    targets = source_targets(narrow, weights, max_copies).withColumn("base", F.least(F.floor(F.coalesce(F.try_divide("target", "source_size"), F.lit(0.0))), F.lit(max_copies)))
    targets = targets.withColumn("rest", F.col("target") - F.col("base") * F.col("source_size"))
    targets = materialise(targets, "mix-targets")

    def spread(table: DataFrame) -> DataFrame:
        return table.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))

    def with_source(rows: DataFrame, right: DataFrame) -> DataFrame:
        """Equi-join on the source, null equal to null; each source is spread over the salts."""
        right = right.withColumnRenamed("source", "source_r")
        same = F.col("source").eqNullSafe(F.col("source_r")) & (F.col("salt_l") == F.col("salt"))
        return rows.withColumn("salt_l", F.pmod("h", F.lit(salts)).cast("int")).join(right, same).drop("source_r", "salt", "salt_l")

    rows = with_source(narrow.where("size > 0").drop("doc_key"), spread(targets.where("rest > 0").select("source", "rest"))).withColumn("before", F.lit(0).cast("long"))
    for depth in (1, 2):
        shift = BITS - depth * LEVEL
        edge = materialise(_boundary(rows, F.shiftright("h", shift), "rest"), f"mix-edge-{depth}")
        rows = with_source(narrow.where("size > 0").drop("doc_key"), spread(edge)).where(F.shiftright("h", shift) == F.col("bucket")).drop("bucket")
    # within the last boundary bucket: the hash whose running sum is nearest to the rest
    fine = rows.groupBy("source", "rest", "before", "h").agg(F.sum("size").alias("words"))
    order = Window.partitionBy("source").orderBy("h").rowsBetween(Window.unboundedPreceding, 0)
    fine = fine.withColumn("upto", F.col("before") + F.sum("words").over(order)).withColumn("off", F.abs(F.col("rest") - F.col("upto")))
    best = fine.groupBy("source").agg(F.min_by(F.struct("h", "off"), F.struct("off", "h")).alias("b"), F.min(F.struct("h", F.abs(F.col("rest") - F.col("before")).alias("off"))).alias("low"))
    best = best.select("source", F.when(F.col("low.off") <= F.col("b.off"), F.col("low.h") - 1).otherwise(F.col("b.h")).alias("threshold"))
    plan = targets.join(best.withColumnRenamed("source", "source_b"), F.col("source").eqNullSafe(F.col("source_b")), "left").drop("source_b")
    plan = materialise(plan.select("source", "source_size", "target", "base", F.coalesce("threshold", F.lit(-1)).alias("threshold")), "mix-plan")

    if keep:
        wide = docs.select(*extra, F.col(id_col).alias("doc_key"), F.col(source_col).alias("source"), text_size(F.col(text_col)).alias("size"), order_hash(F.col(id_col)).alias("h"))
    else:
        wide = narrow
    taken = F.col("size") * (F.col("base") + (F.col("h") <= F.col("threshold")).cast("long"))
    out = with_source(wide, spread(plan))
    return out.select(*(F.col(f"keep_{i}").alias(c) for i, c in enumerate(keep)), *([] if id_col in keep else [F.col("doc_key").alias(id_col)]), "size", "source_size", "target", taken.cast("long").alias("taken"))


ORACLE_SQL = r"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
                  ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
r AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS n FROM s),
w AS (SELECT *, [5.0, 2.0, 1.0][((n - 1) % 3 + 1)::INT]::DOUBLE AS weight, 3.0::DOUBLE * source_size AS cap FROM r),
lv AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / weight, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
              / (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY cap / weight, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM w),
t AS (SELECT source, source_size, least(cap, (SELECT max(level) FROM lv) * weight)::DOUBLE AS target FROM lv),
b AS (SELECT *, CASE WHEN source_size > 0 THEN least(floor(target / source_size), 3)::BIGINT ELSE 0 END AS base FROM t),
c AS (SELECT d.source, h, b.target - b.base * b.source_size AS rest, sum(size) AS words FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source WHERE size > 0 GROUP BY ALL),
u AS (SELECT *, sum(words) OVER (PARTITION BY source ORDER BY h) AS upto FROM c WHERE rest > 0),
o AS (SELECT source, h, abs(rest - upto) AS off FROM u UNION ALL SELECT source, -1, any_value(rest) FROM u GROUP BY source),
x AS (SELECT source, arg_min(h, (off, h)) AS threshold FROM o GROUP BY source)
SELECT d.doc_id, d.size, b.source_size, b.target, (d.size * (b.base + CASE WHEN d.h <= coalesce(x.threshold, -1) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source LEFT JOIN x ON d.source IS NOT DISTINCT FROM x.source
"""
