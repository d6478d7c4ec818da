"""Cost and accuracy measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..config import SlicePlan, Threshold

from ..operators import blocks, chain
from ..operators.range_search import candidates, pruned


def fragments(db: DataFrame, queries: DataFrame, t, plan: SlicePlan, engine: str = "blocks") -> DataFrame:
    """(qid, slice, n): fragments read of each slice; slice i + 1 is read where slices 1..i kept the pair."""
    t = Threshold.parse(t)
    if engine == "blocks":
        every = queries.select("qid", F.explode(F.sequence(F.lit(1), F.lit(plan.k))).alias("slice"))
        return every.join(blocks.fragments(db, queries, t, plan, pruned), ["qid", "slice"], "left").select("qid", "slice", F.coalesce("n", F.lit(0)).alias("n"))
    alive = [F.lit(True)]
    for i in range(1, plan.k):
        alive.append(alive[-1] & chain.keeps(plan, i, t))
    per_query = candidates(db, queries, t, plan.m).groupBy("qid").agg(*(F.count_if(a).alias(f"n{i + 1}") for i, a in enumerate(alive)))
    every = queries.select("qid").join(per_query, "qid", "left")
    stacked = F.explode(F.array(*(F.struct(F.lit(i + 1).alias("slice"), F.coalesce(F.col(f"n{i + 1}"), F.lit(0)).alias("n")) for i in range(plan.k))))
    return every.select("qid", stacked.alias("s")).select("qid", "s.slice", "s.n")


def fragment_totals(db: DataFrame, queries: DataFrame, t, plan: SlicePlan) -> list[int]:
    rows = {r.slice: r.n for r in fragments(db, queries, t, plan).groupBy("slice").agg(F.sum("n").alias("n")).collect()}
    return [rows.get(i + 1, 0) for i in range(plan.k)]


def filtration(counts: DataFrame) -> DataFrame:
    """(slice, n, dropped): share of a slice's fragments that it drops, 1 - next / own."""
    total = counts.groupBy("slice").agg(F.sum("n").alias("n"))
    ahead = F.lead("n").over(Window.orderBy("slice"))
    return total.withColumn("dropped", 1 - F.try_divide(ahead, "n"))


def volume(method: str, plan: SlicePlan, db: DataFrame | None = None, queries: DataFrame | None = None, t=None, postings_per_query: DataFrame | None = None, include_index: bool = False) -> DataFrame:
    """(qid, bytes) read and compared per query; tier-2 bytes only with ``include_index``."""
    row = row_bytes(plan.m)
    if method == "full":
        n = db.count()
        return queries.select("qid", F.lit(n * row).cast("double").alias("bytes"))
    if method == "inverted":
        return postings_per_query.select("qid", F.col("bytes").cast("double").alias("bytes"))
    own = fragments(db, queries, t, SlicePlan(plan.m, plan.k, plan.unit))
    if method == "range":
        own = own.where("slice = 1")
        return own.select("qid", (F.col("n") * (row + (6 if include_index else 0))).cast("double").alias("bytes"))
    first = F.when(F.col("slice") == 1, F.col("n") * tier2_bytes(plan.k)).otherwise(0) if include_index else F.lit(0)
    return own.groupBy("qid").agg(F.sum(F.col("n") * (row / plan.k) + first).alias("bytes"))


def row_bytes(m: int) -> int:
    """Bytes of a fingerprint as 32-bit integers."""
    return 4 * -(-m // 32)


def tier2_bytes(k: int) -> int:
    """4 for the id, 2 for the ones, 2 for each slice's ones."""
    return 4 + 2 + 2 * k


def index_bytes(method: str, rows: int, m: int, k: int = 1, mean_ones: float | None = None) -> int:
    """Bytes held in memory by the accounting of the reported sizes."""
    data = rows * row_bytes(m)
    return {"full": lambda: data, "range": lambda: data + 6 * rows, "chain": lambda: data + rows * tier2_bytes(k), "inverted": lambda: round(rows * mean_ones * 4)}[method]()


def stored_bytes(df: DataFrame) -> DataFrame:
    """(files, bytes) of the Parquet files behind a table."""
    files = df.select("_metadata.file_path", "_metadata.file_size").distinct()
    return files.agg(F.count("*").alias("files"), F.sum("file_size").alias("bytes"))


def speedup(costs: DataFrame, method: str, base: str = "full") -> DataFrame:
    """(t, ratio): cost of ``base`` over cost of ``method``; ``costs`` has (method, t, cost)."""
    a = costs.where(F.col("method") == base).select("t", F.col("cost").alias("base_cost"))
    b = costs.where(F.col("method") == method).select("t", "cost")
    return a.join(b, "t").select("t", F.try_divide("base_cost", "cost").alias("ratio"))


def accuracy(found: DataFrame, truth: DataFrame, keys: tuple[str, ...] = ("qid", "fp_id")) -> DataFrame:
    """(found, true, missing, extra, recall, precision)."""
    a = found.select(*keys).distinct().withColumn("in_found", F.lit(1))
    b = truth.select(*keys).distinct().withColumn("in_truth", F.lit(1))
    both = a.join(b, list(keys), "full_outer")
    f, t = F.count("in_found"), F.count("in_truth")
    hit = F.count_if(F.col("in_found").isNotNull() & F.col("in_truth").isNotNull())
    out = both.agg(f.alias("found"), t.alias("true"), hit.alias("hit"))
    return out.select("found", "true", (F.col("true") - F.col("hit")).alias("missing"), (F.col("found") - F.col("hit")).alias("extra"), F.coalesce(F.try_divide("hit", "true"), F.lit(1.0)).alias("recall"), F.coalesce(F.try_divide("hit", "found"), F.lit(1.0)).alias("precision"))


def break_even(preprocessing_s: float, base_s: float, method_s: float, queries: int) -> float:
    """Number of queries after which the preparation has paid for itself."""
    saved = (base_s - method_s) / queries
    return float("inf") if saved <= 0 else preprocessing_s / saved


def time_batch(df: DataFrame) -> float:
    """Seconds to produce every row, written nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def load_time(df: DataFrame) -> tuple[DataFrame, float]:
    """(persisted table, seconds to read it into memory once)."""
    began = time.perf_counter()
    kept = df.persist(StorageLevel.MEMORY_AND_DISK)
    kept.count()
    return kept, time.perf_counter() - began


def spark_cost(df: DataFrame, name: str = "cost") -> tuple[DataFrame, Observation]:
    """The table with rows and pairs observed while it runs."""
    seen = Observation(name)
    return df.observe(seen, F.count("*").alias("rows"), F.approx_count_distinct(df.columns[0]).alias("keys")), seen


def preprocess(sparse: DataFrame, plan: SlicePlan) -> dict[str, float]:
    """Seconds of each preparation step."""
    from ..operators import index, layout

    out: dict[str, float] = {}

    def timed(name: str, make) -> DataFrame:
        began = time.perf_counter()
        kept = make().persist(StorageLevel.MEMORY_AND_DISK)
        kept.count()
        out[name] = time.perf_counter() - began
        return kept

    base = timed("encode", lambda: sparse)
    ordered = timed("horizontal", lambda: layout.sort_by_ones(base))
    began = time.perf_counter()
    order = layout.collect_bit_order(layout.bit_frequencies(ordered, plan.m))
    timed("vertical", lambda: layout.apply_bit_order(ordered, order))
    out["vertical"] += time.perf_counter() - began - out["vertical"]
    cut = timed("slicing", lambda: layout.prepare(ordered, plan, order)[0])
    timed("tier1", lambda: index.tier1(cut, plan.m))
    timed("tier2", lambda: index.tier2(cut, plan))
    out["total"] = sum(v for k, v in out.items() if k != "encode")
    return out


def bound_violations(db: DataFrame, queries: DataFrame, plan: SlicePlan, engine: str = "blocks") -> DataFrame:
    """Pairs where a bound is below the next one of its chain; there must be none.

    A bound's numerator n and denominator add up to the counts S of both sides, at every step of the chain, so with
    S > 0 the bound rises where n does: where a slice has more common ones than the smaller of its counts.
    ``engine='sql'`` compares the bounds themselves, pair by pair (the check of the block loop).
    """
    if engine == "blocks":
        return blocks.violations(db, queries, plan)
    pairs = db.crossJoin(F.broadcast(queries))
    bad = F.lit(False)
    for i in range(plan.k):
        (n1, d1), (n2, d2) = chain.partial(plan, i), chain.partial(plan, i + 1)
        bad = bad | (n1.cast("long") * d2 < n2.cast("long") * d1)
    return pairs.where(bad).select("qid", "fp_id")


