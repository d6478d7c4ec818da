"""Structured Streaming forms: queries that arrive one at a time, fingerprints built from event windows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState

from ..config import BitOrder, SlicePlan
from ..functions import bits, bounds
from ..operators import chain
from ..operators.common import answer, as_queries, check_threshold, exact_parts
from ..sources import encode

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def search_stream(db: DataFrame, arriving: DataFrame, t, plan: SlicePlan, order: BitOrder, empty_score: float = 1.0) -> DataFrame:
    """Stream-static join: ``arriving`` is a stream of sparse queries (fp_id, positions); answers stream out.

    The stream side is expanded over its compatible ones and joined on ones, so no side is collected.
    """
    t = check_threshold(t)
    queries = as_queries(encode.pack(arriving, plan, order), plan)
    asked = bounds.expand(queries, t, plan.m, out="q_match")
    pairs = asked.join(db, F.col("q_match") == F.col("ones")).where(chain.condition(plan, t))
    inter, uni = exact_parts(plan)
    return answer(pairs.select("qid", "fp_id", inter.alias("inter"), uni.alias("uni")), empty_score)


def read_events(spark: SparkSession, path: str) -> DataFrame:
    """Events as a stream; the zone-less time becomes a TIMESTAMP, which watermarks need."""
    return spark.readStream.schema(EVENTS).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def hour_words() -> list:
    """168 hour-of-week bits in three words."""
    place = F.weekday("ts") * 24 + F.hour("ts")
    return [F.when(F.floor(place / 64) == i, F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(place, F.lit(64)).cast("int"))).otherwise(F.lit(0).cast("long")).alias(f"w{i}") for i in range(3)]


def window_fingerprints(events: DataFrame, kind: str = "tumbling", delay: str | None = "1 hour") -> DataFrame:
    """A user's hour-of-week bits per window: tumbling (1 day), sliding (7 days by 1 day) or session (30 min gap).

    ``delay`` None: the events carry a watermark already (after :func:`deduplicated`).
    """
    if delay:
        events = events.withWatermark("ts", delay)
    rows = events.withColumns({f"w{i}": c for i, c in enumerate(hour_words())})
    span = {"tumbling": lambda: F.window("ts", "1 day"), "sliding": lambda: F.window("ts", "7 days", "1 day"), "session": lambda: F.session_window("ts", "30 minutes")}[kind]()
    out = rows.groupBy(span.alias("span"), "user_id").agg(*(F.bit_or(f"w{i}").alias(f"w{i}") for i in range(3)), F.count("*").alias("events"))
    return out.select(F.col("span.start").alias("start"), F.col("span.end").alias("end"), "user_id", "w0", "w1", "w2", bits.ones(["w0", "w1", "w2"]).alias("ones"), "events")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def append_to_index(arriving: DataFrame, index, checkpoint: str):
    """Micro-batches of sparse rows appended to a written index under its frozen bit order.

    A batch is named by the checkpoint and its epoch, so one that is run again after a failure is not stored twice.
    """
    from ..operators import index as index_ops

    def batch(df: DataFrame, epoch: int) -> None:
        if not df.isEmpty():
            index_ops.append(index, df, batch=f"{checkpoint}#{epoch}")

    return arriving.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def running_fingerprints(events: DataFrame) -> DataFrame:
    """A user's bits so far after each micro-batch, kept as state (update mode)."""
    rows = events.withColumns({f"w{i}": c for i, c in enumerate(hour_words())}).select("user_id", "w0", "w1", "w2")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        words = list(state.get) if state.exists else [0, 0, 0]
        for f in frames:
            for i in range(3):
                for x in f[f"w{i}"]:
                    words[i] |= int(x)
        state.update(tuple(words))
        yield pd.DataFrame({"user_id": [key[0]], "w0": [words[0]], "w1": [words[1]], "w2": [words[2]]})

    shape = "w0 long, w1 long, w2 long"
    return rows.groupBy("user_id").applyInPandasWithState(step, f"user_id long, {shape}", shape, "update", "NoTimeout")


def newest_before(fingerprints: DataFrame, queries: DataFrame) -> DataFrame:
    """As-of join: each query's (user_id, at) newest fingerprint that starts no later."""
    met = queries.join(fingerprints, "user_id").where(F.col("start") <= F.col("at"))
    kept = [c for c in fingerprints.columns if c != "user_id"]
    return met.groupBy("user_id", "at").agg(F.max_by(F.struct(*kept), "start").alias("f")).select("user_id", "at", "f.*")
