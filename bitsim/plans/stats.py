"""Statistics of a fingerprint database."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import BitOrder


def ones_summary(df: DataFrame) -> DataFrame:
    """min, max, median, mode (smallest of ties), mean and population deviation of ones."""
    counts = df.groupBy("ones").agg(F.count("*").alias("n"))
    mode = counts.agg(F.max_by("ones", F.struct("n", -F.col("ones"))).cast("long").alias("ones_mode"))
    s = df.agg(
        F.count("*").alias("n"), F.min("ones").cast("long").alias("ones_min"), F.max("ones").cast("long").alias("ones_max"),
        F.expr("percentile(ones, 0.5)").alias("ones_median"), F.avg("ones").alias("ones_mean"), F.stddev_pop("ones").alias("ones_sd"),
    )
    return s.crossJoin(F.broadcast(mode))  # one row each


def ones_histogram(df: DataFrame) -> DataFrame:
    return df.groupBy(F.col("ones").cast("long").alias("ones")).agg(F.count("*").alias("n"))


def column_summary(frequencies: DataFrame) -> DataFrame:
    return frequencies.agg(F.min("freq").alias("freq_min"), F.max("freq").alias("freq_max"), F.avg("freq").alias("freq_mean"), F.stddev_pop("freq").alias("freq_sd"))


def column_profile(frequencies: DataFrame, order: BitOrder | None = None) -> DataFrame:
    """(place, freq): frequency by place, before (no order) or after the rearrangement."""
    if order is None:
        return frequencies.select(F.col("pos").alias("place"), "freq")
    spots = F.array(*map(F.lit, order.new_of))
    return frequencies.select(F.element_at(spots, F.col("pos") + 1).alias("place"), "freq")


def compare_samples(db: DataFrame, sample: DataFrame) -> DataFrame:
    """(who, n, mean, sd) of the database and of a query sample."""
    one = lambda d, who: d.agg(F.count("*").alias("n"), F.avg("ones").alias("ones_mean"), F.stddev_pop("ones").alias("ones_sd")).select(F.lit(who).alias("who"), "n", "ones_mean", "ones_sd")
    return one(db, "database").unionByName(one(sample, "queries"))


def density(df: DataFrame, m: int) -> DataFrame:
    return df.agg((F.avg("ones") / m).alias("density"))
