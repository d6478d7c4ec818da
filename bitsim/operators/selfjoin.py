"""Similarity self join: all pairs of a database at or over the threshold, block against block.

Rows in order of their ones are packed into blocks, so a block spans few numbers of ones. A block meets the
blocks whose ones are within its bounds: it goes to their buckets of ones (some five of ``WIDTH`` at 0.80, not
every number of ones), and blocks of a bucket are dealt over salts by its share of all blocks, so the middle
of the bell-shaped ones is spread. Each meeting is one run of the chain over the two blocks.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SlicePlan, Threshold
from . import blocks, layout
from .common import answer, check_threshold, stored

#: Ones of a bucket; rows of a block (0.5 MB at 729 bits); blocks of a bucket that one salt takes.
WIDTH, ROWS, PER_SALT = 8, 4_096, 64


def meetings(db: DataFrame, t: Threshold, plan: SlicePlan, rows: int = ROWS) -> DataFrame:
    """Every pair of blocks (a_*, b_*) that may hold a pair at t, once; a block also meets itself."""
    packed = stored(blocks.pack(layout.sort_by_ones(db), plan, rows), "blocks")
    packed = packed.withColumn("key", F.xxhash64("ids")).withColumn("home", F.expr(f"low div {WIDTH}").cast("int"))
    # one row for each bucket of ones
    salts = packed.groupBy("home").agg(F.ceil(F.count("*") / PER_SALT).cast("int").alias("salts"))
    right = packed.join(F.broadcast(salts), "home").withColumn("salt", F.pmod("key", "salts").cast("int")).drop("salts")
    high = F.least(F.floor(F.col("high") * F.lit(t.den) / F.lit(t.num)), F.lit(plan.m))
    buckets = F.sequence(F.col("home"), F.floor(high / WIDTH).cast("int"))
    left = packed.withColumn("bucket", F.explode(buckets)).drop("home").join(F.broadcast(salts.withColumnRenamed("home", "bucket")), "bucket")
    left = left.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).drop("salts")
    a = left.select(*(F.col(c).alias(f"a_{c}") for c in left.columns))
    b = right.select(*(F.col(c).alias(f"b_{c}") for c in right.columns))
    ordered = (F.col("a_low") < F.col("b_low")) | ((F.col("a_low") == F.col("b_low")) & (F.col("a_key") <= F.col("b_key")))
    inside = F.col("b_low") * F.lit(t.num) <= F.col("a_high") * F.lit(t.den)
    return a.join(b, (F.col("a_bucket") == F.col("b_home")) & (F.col("a_salt") == F.col("b_salt")) & ordered & inside)


def _met(batch: pa.RecordBatch, i: int, plan: SlicePlan, t: Threshold):
    """(left block, right block, row numbers, query numbers, common ones) of one meeting; of a block with itself each pair once."""
    a, b = blocks.unpacked(batch, i, plan, "a_"), blocks.unpacked(batch, i, plan, "b_")
    same = batch.column(batch.schema.get_field_index("a_key"))[i].as_py() == batch.column(batch.schema.get_field_index("b_key"))[i].as_py()
    for r, q, inter in blocks.Kernel(plan, a, t.num, t.den).search(b):
        on = (a.ids[q] < b.ids[r]) if same else (a.ids[q] != b.ids[r])
        yield a, b, r[on], q[on], inter[on]


_COLUMNS = [f"{side}_{c}" for side in "ab" for c in ("key", "ids", "ones", "counts", "words")]


def pairs(db: DataFrame, t, plan: SlicePlan, rows: int = ROWS, empty_score: float = 1.0) -> DataFrame:
    """(qid, fp_id, inter, uni, score) with qid < fp_id; of two rows that share an id no pair."""
    t = check_threshold(t)

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                for a, b, r, q, inter in _met(batch, i, plan, t):
                    x, y, inter = a.ids[q], b.ids[r], inter.astype(np.int32)
                    uni = (a.ones[q] + b.ones[r]).astype(np.int32) - inter
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array(inter), pa.array(uni)], ["qid", "fp_id", "inter", "uni"])

    return answer(meetings(db, t, plan, rows).select(*_COLUMNS).mapInArrow(run, "qid long, fp_id long, inter int, uni int"), empty_score)


def isolated(db: DataFrame, t, plan: SlicePlan, rows: int = ROWS) -> DataFrame:
    """Fingerprints that have no neighbour at t. A meeting sends the ids it found a neighbour for, not the pairs."""
    t = check_threshold(t)

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                found = [np.zeros(0, np.int64)]
                for a, b, r, q, _ in _met(batch, i, plan, t):
                    found = [np.unique(np.concatenate([*found, a.ids[q], b.ids[r]]))]
                yield pa.RecordBatch.from_arrays([pa.array(found[0])], ["fp_id"])

    linked = meetings(db, t, plan, rows).select(*_COLUMNS).mapInArrow(run, "fp_id long").distinct()
    return db.select("fp_id", "ones").join(linked, "fp_id", "left_anti")
