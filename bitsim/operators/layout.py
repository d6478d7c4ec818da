"""Preparation of a database: bit frequencies, bit order, row order, slices."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import BitOrder, SlicePlan
from ..sources import encode


def sort_by_ones(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """Rows by (ones, fp_id): a range shuffle and a sort within partitions (both spill to disk)."""
    keys = ("ones", "fp_id")
    out = df.repartitionByRange(partitions, *keys) if partitions else df.repartitionByRange(*keys)
    return out.sortWithinPartitions(*keys)


def bit_frequencies(df: DataFrame, m: int, sample: float | None = None, seed: int = 7, engine: str = "arrow") -> DataFrame:
    """(pos, freq) for all m positions, zeros included. A sample is safe: any bit order gives the same answers."""
    spark = df.sparkSession
    rows = df.sample(sample, seed) if sample else df
    if engine == "sql":
        counted = rows.select(F.explode("positions").alias("pos")).groupBy("pos").agg(F.count("*").alias("freq"))
    else:

        def run(batches):
            total = np.zeros(m, np.int64)
            for b in batches:
                total += np.bincount(b.column(0).flatten().to_numpy(zero_copy_only=False), minlength=m)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(m, dtype=np.int32)), pa.array(total)], ["pos", "freq"])

        counted = rows.select("positions").where("positions is not null").mapInArrow(run, "pos int, freq long").groupBy("pos").agg(F.sum("freq").alias("freq"))
    every = spark.range(m).select(F.col("id").cast("int").alias("pos"))
    return every.join(counted, "pos", "left").select("pos", F.coalesce("freq", F.lit(0)).alias("freq"))


def bit_order(frequencies: DataFrame) -> DataFrame:
    """(old_pos, new_pos, freq): densest first, ties by the lower original position."""
    rank = F.row_number().over(Window.orderBy(F.col("freq").desc(), "pos")) - 1
    return frequencies.select(F.col("pos").alias("old_pos"), rank.alias("new_pos"), "freq")


def collect_bit_order(frequencies: DataFrame) -> BitOrder:
    """The order as a driver tuple of m integers."""
    rows = {r.pos: r.freq for r in frequencies.collect()}
    return BitOrder.densest_first([rows[p] for p in range(len(rows))])


def apply_bit_order(df: DataFrame, order: BitOrder) -> DataFrame:
    """Sparse rows with rearranged positions."""
    spots = F.array(*map(F.lit, order.new_of))
    return df.withColumn("positions", F.array_sort(F.transform("positions", lambda p: F.element_at(spots, p + 1))))


def slice_plan(m: int, k: int, unit: int = 1) -> SlicePlan:
    return SlicePlan(m, k, unit)


def prepare(df: DataFrame, plan: SlicePlan, order: BitOrder | None = None, rearrange: bool = True, sample: float | None = None, engine: str = "arrow") -> tuple[DataFrame, BitOrder]:
    """(fragments, bit order) of sparse rows; ``rearrange=False`` is the ablation with the original order.

    Columns are rearranged and cut before any sort (the order of bits doesn't change the ones), so one
    shuffle carries the final layout.
    """
    if order is None:
        order = collect_bit_order(bit_frequencies(df, plan.m, sample, engine=engine)) if rearrange else BitOrder.identity(plan.m)
    return encode.pack(df, plan, order, engine), order
