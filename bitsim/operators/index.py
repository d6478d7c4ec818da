"""The written index: fragments by ones, tier 1, tier 2, bit order and manifest.

Every change is a numbered step: its rows go to a folder of their own (``seq=<n>``, replaced as a whole when a
step is tried again), tier 1 to ``tier1/v=<n>``, and the manifest ``manifest/v=<n>`` commits it. Readers take the
newest manifest and only the steps it lists, so they never see half a change, and a table that was opened
before stays as it was.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import BitOrder, SlicePlan
from ..schemas import fragment_schema
from . import layout

FORMAT = 2


def tier1(df: DataFrame, m: int) -> DataFrame:
    """(ones, n, first_rank, last_rank) for 0..m; empty entries stay, with null ranks."""
    counted = df.groupBy("ones").agg(F.count("*").alias("n"))
    every = df.sparkSession.range(m + 1).select(F.col("id").cast("int").alias("ones"))
    rows = every.join(counted, "ones", "left").select("ones", F.coalesce("n", F.lit(0)).alias("n"))
    upto = F.sum("n").over(Window.orderBy("ones").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return rows.withColumn("upto", upto).select("ones", "n", F.when(F.col("n") > 0, F.col("upto") - F.col("n")).alias("first_rank"), F.when(F.col("n") > 0, F.col("upto") - 1).alias("last_rank"))


def tier2(fragments: DataFrame, plan: SlicePlan) -> DataFrame:
    """(fp_id, ones, c1..ck)."""
    return fragments.select("fp_id", "ones", *plan.counts)


@dataclass
class Manifest:
    """What a reader must know; queries encoded under another one are refused."""

    m: int
    k: int
    unit: int
    layout: str
    bucket_width: int
    new_of: list[int]
    encoder: str = ""
    empty_score: float = 1.0
    rows: int = 0
    seq: int = 0
    steps: list[int] = field(default_factory=lambda: [0])  # that stored rows
    deletes: list[int] = field(default_factory=list)  # that stored tombstones
    batches: list[str] = field(default_factory=list)
    format: int = FORMAT

    @property
    def plan(self) -> SlicePlan:
        return SlicePlan(self.m, self.k, self.unit)

    @property
    def order(self) -> BitOrder:
        return BitOrder(tuple(self.new_of))


@dataclass
class Index:
    path: str
    manifest: Manifest
    slices: list[DataFrame]  # one wide table, or one table per slice
    tier1: DataFrame

    @property
    def wide(self) -> DataFrame:
        if self.manifest.layout != "wide":
            raise ValueError("a split index has no wide table")
        return self.slices[0]

    def encode_queries(self, sparse: DataFrame, encoder: str | None = None) -> DataFrame:
        """Queries under this index's bit order and slices."""
        from ..sources import encode
        from .common import as_queries

        if encoder is not None and encoder != self.manifest.encoder:
            raise ValueError(f"queries are encoded by {encoder!r}, the index by {self.manifest.encoder!r}")
        return as_queries(encode.pack(sparse, self.manifest.plan, self.manifest.order), self.manifest.plan)


def _write(df: DataFrame, path: str, width: int, mode: str, max_records: int) -> None:
    rows = df.withColumn("ones_bucket", F.expr(f"ones div {width}").cast("int"))
    # a bucket may hold a few percent of all rows: rows of one bucket go to many tasks by the id's hash
    rows = rows.repartitionByRange("ones_bucket", "ones", "fp_id").sortWithinPartitions("ones_bucket", "ones", "fp_id")
    rows.write.mode(mode).partitionBy("ones_bucket").option("maxRecordsPerFile", max_records).parquet(path)


def build(sparse: DataFrame, plan: SlicePlan, path: str, layout_kind: str = "wide", rearrange: bool = True, order: BitOrder | None = None, sample: float | None = None, encoder: str = "", bucket_width: int = 8, max_records: int = 4_000_000, mode: str = "errorifexists") -> Index:
    """Writes the index of sparse rows: one shuffle, range-partitioned by (ones, fp_id)."""
    spark = sparse.sparkSession
    fragments, order = layout.prepare(sparse, plan, order, rearrange, sample)
    manifest = Manifest(plan.m, plan.k, plan.unit, layout_kind, bucket_width, list(order.new_of), encoder)
    _write_step(fragments, path, manifest, 0, mode, max_records)
    return _commit(spark, path, manifest, mode)


def _parts(manifest: Manifest) -> list[tuple[str, list[str]]]:
    """(name, columns) of the stored tables."""
    plan = manifest.plan
    if manifest.layout == "wide":
        return [("wide", fragment_schema(plan).fieldNames())]
    return [(f"slice_{j + 1}", ["fp_id", "ones", *(plan.counts if j == 0 else []), *plan.word_columns[j]]) for j in range(plan.k)]


def _write_step(fragments: DataFrame, path: str, manifest: Manifest, seq: int, mode: str, max_records: int) -> None:
    for name, columns in _parts(manifest):
        _write(fragments.select(*columns), f"{path}/{name}/seq={seq}", manifest.bucket_width, mode, max_records)


def _commit(spark: SparkSession, path: str, manifest: Manifest, mode: str = "overwrite") -> Index:
    """Tier 1 and the manifest of a finished step."""
    rows = tier1(_tables(spark, path, manifest)[0], manifest.m).collect()
    spark.createDataFrame(rows, "ones int, n long, first_rank long, last_rank long").coalesce(1).write.mode(mode).parquet(f"{path}/tier1/v={manifest.seq}")
    manifest = replace(manifest, rows=sum(r.n for r in rows))
    spark.createDataFrame([(json.dumps(asdict(manifest)),)], "value string").coalesce(1).write.mode(mode).text(f"{path}/manifest/v={manifest.seq}")
    return open_index(spark, path)


def _tables(spark: SparkSession, path: str, manifest: Manifest) -> list[DataFrame]:
    plan = manifest.plan
    full, out = fragment_schema(plan), []
    gone = None
    if manifest.deletes:
        gone = spark.read.schema("fp_id long, step long").parquet(f"{path}/deleted").where(F.col("step").isin(manifest.deletes))
    for name, columns in _parts(manifest):
        schema = full.__class__([f for f in full.fields if f.name in columns]).add("seq", "long").add("ones_bucket", "integer")
        df = spark.read.schema(schema).parquet(f"{path}/{name}").where(F.col("seq").isin(manifest.steps))
        if gone is not None:  # a row is hidden by deletions that came after it
            later = gone.select(F.col("fp_id").alias("gone_id"), "step")
            df = df.join(later, (F.col("fp_id") == F.col("gone_id")) & (F.col("seq") < F.col("step")), "left_anti")
        never_null = [*plan.counts, *plan.all_words]  # a file's columns count as nullable; see fragment_schema
        df = df.select(*(F.coalesce(c, F.lit(0).cast(df.schema[c].dataType)).alias(c) if c in never_null else c for c in df.columns if c != "seq"))
        out.append(df.withColumn("ones_bucket", F.col("ones_bucket").alias("ones_bucket", metadata={"width": manifest.bucket_width})))
    return out


def open_index(spark: SparkSession, path: str) -> Index:
    newest = spark.read.text(f"{path}/manifest").orderBy(F.col("v").desc()).first()
    manifest = Manifest(**json.loads(newest.value))
    if manifest.format != FORMAT:
        raise ValueError(f"index format {manifest.format}, this code reads {FORMAT}")
    return Index(path, manifest, _tables(spark, path, manifest), spark.read.parquet(f"{path}/tier1/v={manifest.seq}"))


def append(index: Index, sparse: DataFrame, max_records: int = 4_000_000, batch: str | None = None) -> Index:
    """New rows under the frozen bit order; answers stay exact, only pruning weakens as data drift.

    ``batch`` names the rows: a batch that was appended before is left out, so a retry does not repeat it.
    """
    from ..sources import encode

    spark = sparse.sparkSession
    now = open_index(spark, index.path).manifest
    if batch is not None and batch in now.batches:
        return open_index(spark, index.path)
    step = replace(now, seq=now.seq + 1, steps=[*now.steps, now.seq + 1], batches=[*now.batches, batch] if batch is not None else now.batches)
    _write_step(encode.pack(sparse, now.plan, now.order), index.path, step, step.seq, "overwrite", max_records)
    return _commit(spark, index.path, step)


def delete(index: Index, ids: DataFrame) -> Index:
    """Tombstones: rows stored so far are left out by an anti-join until a rebuild; an id appended later is seen again."""
    spark = ids.sparkSession
    now = open_index(spark, index.path).manifest
    step = replace(now, seq=now.seq + 1, deletes=[*now.deletes, now.seq + 1])
    ids.select(F.col(ids.columns[0]).cast("long").alias("fp_id")).write.mode("overwrite").parquet(f"{index.path}/deleted/step={step.seq}")
    return _commit(spark, index.path, step)


def drift(index: Index, sparse: DataFrame) -> DataFrame:
    """How far new rows' bit order would move from the frozen one: (positions, mean_shift, max_shift)."""
    fresh = layout.bit_order(layout.bit_frequencies(sparse, index.manifest.m))
    frozen = sparse.sparkSession.createDataFrame(list(enumerate(index.manifest.new_of)), "old_pos int, frozen_pos int")
    shift = F.abs(F.col("new_pos") - F.col("frozen_pos"))
    return fresh.join(F.broadcast(frozen), "old_pos").agg(F.count("*").alias("positions"), F.avg(shift).alias("mean_shift"), F.max(shift).alias("max_shift"))
