"""Sources and sinks of fingerprints and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import encode


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_bitstrings(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    """CSV of fp_id, bits ('0101...')."""
    return encode.from_bitstring(spark.read.schema("fp_id long, bits string").csv(path, sep=sep))


def read_positions(spark: SparkSession, path: str) -> DataFrame:
    """JSON lines {fp_id, positions: [..]}."""
    return encode.from_positions(spark.read.schema("fp_id long, positions array<int>").json(path))


def read_hex(spark: SparkSession, path: str) -> DataFrame:
    """Text lines '<fp_id> <hex digits>': each hex digit is four bits, the highest first."""
    rows = spark.read.text(path).select(F.split("value", r"\s+").alias("p"))
    digits = F.filter(F.split(F.element_at("p", 2), ""), lambda c: c != "")
    bits = F.array_join(F.transform(digits, lambda d: F.lpad(F.conv(d, 16, 2), 4, "0")), "")
    return encode.from_bitstring(rows.select(F.element_at("p", 1).cast("long").alias("fp_id"), bits.alias("bits")))


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Answers as Parquet, CSV or JSON, clustered by query."""
    answers.repartition("qid").sortWithinPartitions("qid", "score").write.mode(mode).format(fmt).save(path)
