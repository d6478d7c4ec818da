"""Query samples and tables of the experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import encode


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sample_queries(db: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """The n rows with the smallest md5 of seed and id: the same sample in every engine."""
    key = F.md5(F.concat(F.lit(f"{seed}-"), F.col("fp_id").cast("string")))
    return db.withColumn("sample_key", key).orderBy("sample_key").limit(n).drop("sample_key")


def sample_size(rows: int) -> int:
    """A tenth of the rows, 20 at least and 1,000 (the reported number) at most."""
    return min(1000, max(20, rows // 10))


ENCODERS = {
    "letter_pairs": (729, lambda s, d: encode.letter_pairs(load(s, d, "documents"))),
    # the first 400 characters only: a small input of tests, no registered query reads it
    "letter_pairs_400": (729, lambda s, d: encode.letter_pairs(load(s, d, "documents"), chars=400)),
    "hashed_words_881": (881, lambda s, d: encode.hashed_words(load(s, d, "documents"), 881)),
    "hashed_words_1024": (1024, lambda s, d: encode.hashed_words(load(s, d, "documents"), 1024)),
    "hashed_words_2048": (2048, lambda s, d: encode.hashed_words(load(s, d, "documents"), 2048)),
    "sign_bits": (64, lambda s, d: encode.sign_bits(load(s, d, "embeddings"))),
    "basket": (150, lambda s, d: encode.basket(load(s, d, "orders"), load(s, d, "lineitem"), load(s, d, "part"))),
    "hour_of_week": (168, lambda s, d: encode.hour_of_week(load(s, d, "events"))),
    "event_hours": (120, lambda s, d: encode.event_hours(load(s, d, "events"))),
    "event_props": (100, lambda s, d: encode.event_props(load(s, d, "events"))),
    "page_pairs": (729, lambda s, d: encode.page_pairs(load(s, d, "pages"))),
    "turn_pairs": (729, lambda s, d: encode.turn_pairs(load(s, d, "conversations"))),
    "bench_pairs": (729, lambda s, d: encode.bench_pairs(load(s, d, "benchmark"))),
}


def sparse(spark: SparkSession, sf_dir: str, encoder: str) -> tuple[DataFrame, int]:
    """(sparse rows, bit width) of an encoder; ``part_suppliers`` has one bit per supplier."""
    if encoder == "part_suppliers":
        return encode.part_suppliers(load(spark, sf_dir, "lineitem")), load(spark, sf_dir, "supplier").count()
    m, make = ENCODERS[encoder]
    return make(spark, sf_dir), m
