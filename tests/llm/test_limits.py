"""Values at the limits: huge components, letters of other alphabets."""

from bitsim.llm import license_scan, topk_segments, toxicity_gru


def test_huge_components_take_no_part(spark):
    big = topk_segments.largest(2)
    rows = [(0, [1.0, 1.0]), (50, [1e30, 1.0]), (1, [1e30, 1.0]), (2, [2.0, 0.0]), (3, [float("inf"), 0.0]), (4, [big / 256.0, -big / 256.0]), (5, [float("nan"), 1.0]), (100, [-big / 256.0, big / 256.0]), (6, [1.7e308, 1.0])]
    found = topk_segments.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert {(r.query_id, r.vec_id, r.score) for r in found if r.query_id == 0} == {(0, 2, 512 * 256), (0, 4, 0), (0, 100, 0)}
    assert (100, 4, -2 * big * big) in {(r.query_id, r.vec_id, r.score) for r in found}
    assert {r.query_id for r in found} == {0, 100}


def test_only_ascii_is_lower_cased(spark):
    kelvin, plain = "LiKed MIT LICENSE", "MIT License"
    rows = {r.doc_id: r for r in license_scan.scan_licenses(spark.createDataFrame([(1, kelvin), (2, plain), (3, "MİT License")], "doc_id long, text string")).collect()}
    assert [rows[i].base_labels for i in (1, 2, 3)] == ["mit", "mit", ""]
    words = spark.createDataFrame([(1, "alpha Key beta gamma"), (2, "alpha key beta gamma")], "doc_id long, text string")
    rows = {r.doc_id: r.labels for r in license_scan.scan_licenses(words, templates=[("own", "alpha key beta gamma")]).collect()}
    assert rows == {1: "", 2: "own"}


def test_queries_of_top_k_are_not_broadcast(spark, monkeypatch):
    rows = [(i, [float(i % 7), float(i % 5) - 2.0]) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    want = {tuple(r) for r in topk_segments.top_k(df).collect()}
    for name, value in (("ROW_BLOCK", 16), ("QUERY_BLOCK", 2), ("HELD", 3)):  # many blocks; held rows are sent on the way
        monkeypatch.setattr(topk_segments, name, value)
    found = topk_segments.top_k(df)
    assert {tuple(r) for r in found.collect()} == want and len(want) == 30
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Broadcast" not in plan


def test_training_takes_no_memory_of_the_driver(spark, monkeypatch):
    texts = [f"{'awful nasty' if i % 3 == 0 else 'kind gentle'} words number {i % 7}" for i in range(90)]
    toxic = [int(i % 3 == 0) for i in range(90)]
    want = toxicity_gru.train_model(texts, toxic)
    monkeypatch.setattr(toxicity_gru, "train_model", None)  # not called in this process
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    model = toxicity_gru.fit(docs, spark.createDataFrame(list(enumerate(toxic)), "doc_id long, toxic int"))
    assert model.scale == want.scale and (model.table == want.table).all() and all((model.weights[k] == v).all() for k, v in want.weights.items())
