"""What the searches share: queries, their size guard, and the answer's columns."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..config import SlicePlan, Threshold
from ..functions import bits, similarity

#: Queries of one broadcast (about 80 rows of 250 bytes each once expanded: 80 MB). More are split into blocks, each its own pass.
QUERY_BLOCK = 4_000


def as_queries(fragments: DataFrame, plan: SlicePlan, id_col: str = "fp_id") -> DataFrame:
    """Fragments of the queries with prefixed columns: qid, q_ones, q_c*, q_s*."""
    names = ["ones", *plan.counts, *plan.all_words]
    return fragments.select(F.col(id_col).alias("qid"), *(F.col(c).alias(f"q_{c}") for c in names))


def ones_of(queries: DataFrame, ones: str = "q_ones") -> dict[int, int]:
    """Queries by number of ones (at most m + 1 entries): one small job tells both size and bounds."""
    return {r[0]: r[1] for r in queries.groupBy(ones).count().collect()}


def in_blocks(queries: DataFrame, search: Callable[[DataFrame], DataFrame], block: int = QUERY_BLOCK, size: int | None = None) -> DataFrame:
    """``search`` of the queries, which it broadcasts: checked to be at most about ``block`` rows a time."""
    n = queries.count() if size is None else size
    parts = -(-n // block)
    if parts <= 1:
        return search(queries)
    out = None
    for p in range(parts):
        found = search(queries.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == p))
        out = found if out is None else out.unionByName(found)
    return out


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path in the folder all executors share (``spark.checkpoint.dir``).

    Where it is unset, a run on one machine gets a temporary one and a cluster an error, since its executors
    would write to disks of their own.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='bitsim-shared-')}"
        spark.sparkContext.setCheckpointDir(found)
    return f"{found.rstrip('/')}/bitsim-{label}-{uuid.uuid4().hex}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` written to the shared folder and read back."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def with_query(db: DataFrame, q: Row, queries: DataFrame) -> DataFrame:
    """``db`` beside one query, whose columns are literals."""
    return db.select("*", *(F.lit(q[c]).cast(queries.schema[c].dataType).alias(c) for c in queries.columns))


def one_by_one(queries: DataFrame, search: Callable[[Row], DataFrame]) -> DataFrame | None:
    """``search`` of every query, one job after the other, each appended to one written table; None without queries."""
    path, schema = shared_path(queries.sparkSession, "each"), None
    for q in queries.toLocalIterator():
        found = search(q)
        found.write.mode("append").parquet(path)
        schema = found.schema
    return queries.sparkSession.read.schema(schema).parquet(path) if schema else None


def both_ones() -> Column:
    return F.col("q_ones") + F.col("ones")


def exact_parts(plan: SlicePlan) -> tuple[Column, Column]:
    """(inter, uni) of a joined pair over all words."""
    inter = bits.common_ones([f"q_{c}" for c in plan.all_words], plan.all_words)
    return inter, similarity.union_ones(inter, F.col("q_ones"), F.col("ones"))


def answer(pairs: DataFrame, empty_score: float, extra: tuple[str, ...] = ()) -> DataFrame:
    """qid, fp_id, inter, uni, score; with ``empty_score`` 0 the pair of two empty vectors is no answer."""
    if not empty_score:
        pairs = pairs.where("uni > 0")
    return pairs.select("qid", "fp_id", *extra, F.col("inter").cast("int").alias("inter"), F.col("uni").cast("int").alias("uni"), similarity.tanimoto(F.col("inter"), F.col("uni"), empty_score).alias("score"))


def check_threshold(t) -> Threshold:
    t = Threshold.parse(t)
    if not t.num:
        raise ValueError("threshold 0 qualifies every pair: use the full scan")
    return t
