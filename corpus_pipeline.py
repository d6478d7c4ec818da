"""Training-corpus pipeline: five of the operators in order, each on all that its predecessor kept.

toxicity (rejected documents go), near duplicates (one document of each group stays), benchmark
decontamination (documents with a benchmark window go), personal data (spans are replaced by their
kind), mixing (each document is repeated as often as the mix takes it). Every stage's result is written
to the shared folder and read again. Other columns are passed on, whatever their names. SQL can't express the first two stages, so ``ORACLE_SQL`` is None.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitsim.llm import mixing, near_dedup, pii_skipchain, toxicity_gru, winnowing
from bitsim.llm.common import broadcast_if_small, discard, materialise

ORACLE_SQL = None


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _numbered(docs: DataFrame) -> DataFrame:
    """``docs`` with columns in_0, in_1, ..: whatever an operator adds, no name can clash."""
    return docs.toDF(*(f"in_{i}" for i in range(len(docs.columns))))


def _named(docs: DataFrame, numbered: DataFrame, *more: str) -> DataFrame:
    """The columns of ``docs`` again, and ``more``."""
    return numbered.select(*(F.col(f"in_{i}").alias(c) for i, c in enumerate(docs.columns)), *more)


def _at(docs: DataFrame, name: str) -> str:
    return f"in_{docs.columns.index(name)}"


def _free(docs: DataFrame, name: str) -> str:
    """``name``, with underscores until no column of ``docs`` has it."""
    while name.lower() in (c.lower() for c in docs.columns):
        name += "_"
    return name


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents under the cut of the network trained on the labelled rows."""
    model = toxicity_gru.fit(docs, _table(spark, sf_dir, "labels"))
    scored = toxicity_gru.score(_numbered(docs), model, _at(docs, "text"), out="toxicity")
    return _named(docs, scored.where(F.col("toxicity") < toxicity_gru.CUT))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of each near-duplicate group (five words, similarity 0.8); of repeated rows one stays."""
    found = near_dedup.near_duplicates(docs, k=5).where("doc_id is not null")
    decided = materialise(found.groupBy("doc_id").agg(F.max("kept").alias("kept"), F.count("*").alias("times")), "dedup-decided")
    gone = broadcast_if_small(decided.where("not kept").select("doc_id"))
    out = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    repeated = decided.where("kept and times > 1").select("doc_id")
    if repeated.limit(1).count():
        once = out.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]).select(*docs.columns)
        out = out.join(repeated, "doc_id", "left_anti").select(*docs.columns).unionByName(once)
    return out


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any benchmark window."""
    found = winnowing.scan_benchmark(_numbered(docs), _table(spark, sf_dir, "benchmark"), _at(docs, "text"), with_text=True)
    return _named(docs, found.where(F.size("bench_ranges") == 0))


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data and secrets replaced by their kind."""
    out = _named(docs, pii_skipchain.detect(_numbered(docs), _at(docs, "text"), redact=True))
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def mix_to_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it, numbered by ``mix_copy`` (with underscores if the input has that column)."""
    numbered = _numbered(docs)
    mixed = mixing.mix_sources(numbered, _at(docs, "doc_id"), _at(docs, "text"), _at(docs, "source"), keep=numbered.columns)
    copies = F.sequence(F.lit(1), F.expr("cast(taken div size as int)"))
    return _named(docs, mixed.where("taken > 0").withColumn("copy", F.explode(copies)), F.col("copy").alias(_free(docs, "mix_copy")))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("personal_data", redact_personal_data),
    ("mixing", mix_to_weights),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = before = _table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
        if before is not docs and name != STAGES[0][0]:
            discard(before)
        before = docs
    return docs
