"""Written indexes, plans, streams, SQL names and reports."""

import pytest
from pyspark.sql import functions as F

from bitsim.config import SlicePlan
from bitsim.functions import sql as sql_names
from bitsim.operators import chain, index, layout, range_search
from bitsim.operators.common import as_queries
from bitsim.plans import report, workload
from bitsim.sources import encode, io
from bitsim.streaming import streams

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((r.qid, r.fp_id, r.inter, r.uni) for r in df.collect())


def plan_text(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


@pytest.mark.parametrize("kind", ["wide", "split"])
def test_index_round_trip(spark, tmp_path, kind):
    sparse, m = workload.sparse(spark, SF, "letter_pairs")
    plan = SlicePlan(m, 4)
    old, new = sparse.where("fp_id % 3 > 0"), sparse.where("fp_id % 3 = 0")
    ix = index.build(old, plan, str(tmp_path / "ix"), kind, encoder="letter_pairs")
    assert ix.manifest.rows == old.count() and ix.tier1.count() == m + 1
    ix = index.append(ix, new)
    queries = ix.encode_queries(workload.sample_queries(sparse, 10), "letter_pairs")
    db, _ = layout.prepare(sparse, plan)
    want = chain.search(db, as_queries(workload.sample_queries(db, 10), plan), "0.80", plan)
    search = (lambda i: chain.search(i.wide, queries, "0.80", plan)) if kind == "wide" else (lambda i: chain.search_split(i.slices, queries, "0.80", plan))
    assert rows(search(ix)) == rows(want)
    gone = [r.fp_id for r in want.limit(2).collect()]
    ix = index.delete(ix, spark.createDataFrame([(g,) for g in gone], "fp_id long"))
    assert rows(search(ix)) == [r for r in rows(want) if r[1] not in gone]
    assert index.drift(ix, sparse).first().positions == m
    with pytest.raises(ValueError):
        ix.encode_queries(sparse, "hashed_words_881")


def test_plans(spark, tmp_path):
    sparse, m = workload.sparse(spark, SF, "letter_pairs")
    plan = SlicePlan(m, 4)
    ix = index.build(sparse, plan, str(tmp_path / "ix"))
    queries = ix.encode_queries(workload.sample_queries(sparse, 3)).persist()
    queries.count()
    text = plan_text(chain.search(ix.wide, queries, "0.90", plan))  # blocks: a pruned scan and one Arrow pass
    assert "MapInArrow" in text and "Join" not in text and "Exchange" not in text and "ones_bucket" in text.split("PartitionFilters")[1][:200]
    text = plan_text(chain.search(ix.wide, queries, "0.90", plan, engine="sql"))
    assert "BroadcastHashJoin" in text and "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    assert "PartitionFilters: [isnotnull(ones_bucket" in text or "ones_bucket" in text.split("PartitionFilters:")[1][:200]
    assert "MapInArrow" not in text.split("Scan parquet")[0]
    split = index.build(sparse, plan, str(tmp_path / "sp"), "split")
    text = plan_text(range_search.pruned(split.slices[2], [100]).select("fp_id", *plan.word_columns[2]))
    scan = text.split("ReadSchema:")[1].split("\n")[0]
    assert "s3_w0" in scan and "s1_w0" not in scan and "s4_w0" not in scan
    queries.unpersist()


def test_sql_names(spark):
    sql_names.register(spark)
    assert spark.sql("SELECT tanimoto(array(7L, 1L), array(3L, 1L)) s, fp_ones(array(-1L)) n, tanimoto(array(0L), array(0L)) e").first() == (0.75, 64, 1.0)
    assert [r.ones for r in spark.sql("SELECT * FROM bound_rows(7, 3, 4)").collect()] == [6, 7, 8, 9]
    assert [r.pos for r in spark.sql("SELECT pos FROM VALUES (array(5L, -9223372036854775808L)) t(w), LATERAL fp_positions(w)").collect()] == [0, 2, 127]
    df = spark.createDataFrame([(1, 1), (1, 6), (2, 8)], "k int, w long")
    assert sorted(map(tuple, sql_names.or_words(df, "k", ["w"]).collect())) == [(1, 7), (2, 8)] == sorted(map(tuple, sql_names.or_words_arrow(df, "k", "w").collect()))
    sql_names.register_search(spark, "found", df)
    assert spark.table("found").count() == 3


def test_reports(spark):
    costs = spark.createDataFrame([("a", "0.7", 1, 5), ("a", "0.7", 2, 3), ("b", "0.7", 1, 9)], "method string, t string, slice int, n long")
    assert report.cost_rollup(costs).where("level = 7").first().n == 17
    hits = spark.createDataFrame([("en", "s1", 1.0), ("de", "s1", 0.5)], "lang string, source string, score double")
    assert report.hits_cube(hits).where("lang is null and source is null").first().n == 2
    assert report.hits_sets(hits).count() == 4
    assert report.speed_table(spark.createDataFrame([("0.7", "a", 1.0), ("0.7", "b", 2.0)], "t string, method string, cost double")).first().asDict() == {"t": "0.7", "a": 1.0, "b": 2.0}


def test_sinks(spark, tmp_path):
    df = spark.createDataFrame([(1, 2, 3, 4, 0.75)], "qid long, fp_id long, inter int, uni int, score double")
    for fmt in ("parquet", "csv", "json"):
        io.write_answers(df, str(tmp_path / fmt), fmt)
    assert spark.read.json(str(tmp_path / "json")).first().score == 0.75


def finish(query):
    query.processAllAvailable()
    query.stop()


def test_query_stream(spark, tmp_path):
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    plan = SlicePlan(m, 4)
    db, order = layout.prepare(sparse, plan)
    asked = workload.sample_queries(sparse, 8)
    asked.repartition(3).write.parquet(str(tmp_path / "q"))
    arriving = spark.readStream.schema(asked.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    finish(streams.search_stream(db, arriving, "0.70", plan, order).writeStream.format("memory").queryName("hits").option("checkpointLocation", str(tmp_path / "c")).start())
    want = chain.search(db, as_queries(encode.pack(asked, plan, order), plan), "0.70", plan)
    assert rows(spark.table("hits")) == rows(want)


@pytest.mark.parametrize("kind", ["tumbling", "sliding", "session"])
def test_window_fingerprints(spark, tmp_path, kind):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(1).write.parquet(str(tmp_path / "e"))
    live = streams.read_events(spark, str(tmp_path / "e"))
    df = streams.window_fingerprints(streams.deduplicated(live), kind, None) if kind == "tumbling" else streams.window_fingerprints(live, kind)
    finish(df.writeStream.format("memory").queryName(f"w_{kind}").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).start())
    batch = streams.window_fingerprints(events.withColumn("ts", F.col("ts").cast("timestamp")), kind)
    limit = events.agg(F.max("ts").cast("timestamp") - F.expr("interval 1 hour")).first()[0]
    key = lambda d: sorted((r.start, r.user_id, r.w0, r.w1, r.w2, r.ones, r.events) for r in d.collect())
    assert key(spark.table(f"w_{kind}")) == key(batch.where(F.col("end") <= F.lit(limit)))


def test_running_state_and_as_of(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(2).write.parquet(str(tmp_path / "e"))
    live = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "e")).withColumn("ts", F.col("ts").cast("timestamp"))
    finish(streams.running_fingerprints(live).writeStream.format("memory").queryName("running").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).start())
    got = {r.user_id: (r.w0, r.w1, r.w2) for r in spark.table("running").groupBy("user_id").agg(*(F.bit_or(f"w{i}").alias(f"w{i}") for i in range(3))).collect()}
    words = events.withColumn("ts", F.col("ts").cast("timestamp")).withColumns({f"w{i}": c for i, c in enumerate(streams.hour_words())})
    assert got == {r.user_id: (r.w0, r.w1, r.w2) for r in words.groupBy("user_id").agg(*(F.bit_or(f"w{i}").alias(f"w{i}") for i in range(3))).collect()}
    prints = streams.window_fingerprints(events.withColumn("ts", F.col("ts").cast("timestamp")))
    asked = prints.groupBy("user_id").agg(F.max("start").alias("at"))
    newest = streams.newest_before(prints, asked)
    assert newest.count() == asked.count() and newest.where("start <> at").count() == 0


def test_stream_appends(spark, tmp_path):
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    ix = index.build(sparse.where("fp_id < 100"), SlicePlan(m, 2), str(tmp_path / "ix"))
    sparse.where("fp_id >= 100").write.parquet(str(tmp_path / "q"))
    q = streams.append_to_index(spark.readStream.schema(sparse.schema).parquet(str(tmp_path / "q")), ix, str(tmp_path / "c"))
    q.awaitTermination(120)
    assert index.open_index(spark, ix.path).manifest.rows == sparse.count()


def test_changes_are_steps(spark, tmp_path):
    """Retried batches are stored once, deleted ids can come back, readers see whole steps, caches stay."""
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    sparse = sparse.persist()
    first, more = sparse.where("fp_id % 2 = 0"), sparse.where("fp_id % 2 = 1")
    for kind in ("wide", "split"):
        ix = index.build(first, SlicePlan(m, 2), f"{tmp_path}/{kind}", kind)
        old = index.open_index(spark, ix.path)
        ix = index.append(ix, more, batch="b#0")
        assert ix.manifest.rows == sparse.count() == index.append(ix, more, batch="b#0").manifest.rows
        assert [t.count() for t in old.slices] == [first.count()] * len(old.slices)  # opened before the step
        # a step that failed halfway is not seen, and its retry replaces it
        index._write_step(encode.pack(more.limit(3), ix.manifest.plan, ix.manifest.order), ix.path, ix.manifest, ix.manifest.seq + 1, "overwrite", 1000)
        assert index.open_index(spark, ix.path).slices[0].count() == sparse.count()
        gone = more.select("fp_id").limit(5)
        ix = index.delete(ix, gone)
        assert ix.manifest.rows == sparse.count() - 5 and ix.tier1.agg({"n": "sum"}).first()[0] == sparse.count() - 5
        back = more.join(gone, "fp_id", "left_semi")
        ix = index.append(ix, back)
        assert ix.manifest.rows == sparse.count() and sorted(r.fp_id for r in ix.slices[0].select("fp_id").collect()) == sorted(r.fp_id for r in sparse.collect())
    assert sparse.is_cached
    sparse.unpersist()


def test_screening_moves_each_text_once(spark, tmp_path):
    from bitsim.plans import catalog

    base = "the quick brown fox jumps over the lazy dog while seven wizards vex bold judges by milk "
    texts = [base + f"alpha{'bcdefg'[i % 6]} " * (1 + i % 3) for i in range(60)] + [None, "", "", "zz qq", None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as with big tables: only what is asked for is broadcast
    try:
        found = catalog.screened_documents(spark, str(tmp_path))
        rows = found.collect()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    import duckdb

    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    assert sorted(map(tuple, rows)) == sorted(con.execute(catalog.oracle_sql()["screened_documents"]).fetchall()) and rows
    physical = found._jdf.queryExecution().executedPlan().toString()
    assert physical.split("== Initial Plan ==")[0].count("SortMergeJoin") <= 1
