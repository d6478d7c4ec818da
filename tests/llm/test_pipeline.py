"""The pipeline stage by stage against brute force, and on edge rows."""

import re

import pytest

import corpus_pipeline
from bitsim.llm import pii_skipchain, toxicity_gru, winnowing

SF = "/root/testdata/sf0.001"


def shingles(text, k=5):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").persist()
    bench = [(str(r.item_id), r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "near_duplicates", "decontamination", "personal_data", "mixing"] and corpus_pipeline.ORACLE_SQL is None
    before = {r.doc_id: r for r in docs.collect()}

    tox = corpus_pipeline.drop_toxic(spark, docs, SF).persist()
    kept = {r.doc_id: r for r in tox.collect()}
    assert tox.columns == docs.columns and all(kept[i] == before[i] for i in kept)
    model = toxicity_gru.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    scores = {r.doc_id: r.score for r in toxicity_gru.score(docs.select("doc_id", "text"), model).collect()}
    assert set(kept) == {i for i, s in scores.items() if s < toxicity_gru.CUT}

    near = corpus_pipeline.drop_near_duplicates(spark, tox, SF).persist()
    ids, sets = sorted(kept), {i: shingles(kept[i].text) for i in kept}
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for n, i in enumerate(ids):
        for j in ids[:n]:
            if sets[i] and sets[j] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    assert sorted(r.doc_id for r in near.collect()) == [i for i in ids if find(i) == i] and near.columns == docs.columns

    clean = corpus_pipeline.drop_contaminated(spark, near, SF).persist()
    rows = near.orderBy("doc_id").collect()
    hits = winnowing.reference_contamination([r.text for r in rows], bench)
    assert sorted(r.doc_id for r in clean.collect()) == [r.doc_id for r, h in zip(rows, hits, strict=True) if not h[1]] and clean.columns == docs.columns

    private = corpus_pipeline.redact_personal_data(spark, clean, SF).persist()
    assert private.columns == docs.columns
    for r in private.collect():
        assert not pii_skipchain.base_spans(r.text) and r.n_chars == len(r.text)
        if not any(c in "0123456789@" for c in before[r.doc_id].text):
            assert r.text == before[r.doc_id].text

    mixed = corpus_pipeline.mix_to_weights(spark, private, SF).collect()
    own = {r.doc_id: r for r in private.collect()}
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))
    assert all(own[r.doc_id].text == r.text and 1 <= r.mix_copy <= 3 for r in mixed)
    assert sum(map(size, mixed)) == pytest.approx(sum(map(size, own.values())), rel=0.35)  # whole documents of small sources

    whole = corpus_pipeline.run(spark, SF)
    assert sorted((r.doc_id, r.mix_copy) for r in whole.collect()) == sorted((r.doc_id, r.mix_copy) for r in mixed)


def test_edge_rows(spark, tmp_path):
    rows = [(1, "a b c d e f g", "en", "s", 7, "x"), (1, "a b c d e f g", "en", "s", 7, "x"), (None, None, None, None, None, None), (2, "", None, "s", 0, "x"), (3, "w " * 20_000, "en", None, 40_000, "x"), (4, "mail a@b.co", "en", "t", 11, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, 1, 0), (None, None, None)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, out, str(tmp_path))
        assert out.columns == docs.columns
        got = sorted((r.doc_id or 0) for r in out.collect())
        assert got == ([0, 1, 1, 2, 3, 4] if name == "toxicity" else [0, 1, 2, 3, 4]), name
    assert {r.text for r in out.where("doc_id = 4").collect()} == {"mail <email>"}
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, str(tmp_path)).count() == 0
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0


def test_clashing_columns_and_secrets(spark, tmp_path):
    names = ["pii_spans", "bench_words", "bench_items", "bench_ranges", "toxicity", "toxicity_of_row", "mix_copy", "size", "taken", "salt", "h", "base", "kept", "component"]
    text = 'as said the token = "6df57b16f87eabefefcab67b433efd90636bb6bd" opens it, once more 6df57b16f87eabefefcab67b433efd90636bb6bd'
    docs = spark.createDataFrame([(i, text if i == 3 else f"some words of {'abcdefghij'[i]} " * (i + 1), "s", *range(len(names))) for i in range(6)], "doc_id long, text string, source string, " + ", ".join(f"{n} long" for n in names))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, out, str(tmp_path))
        assert out.columns == docs.columns
        assert all(tuple(r)[3:] == tuple(range(len(names))) for r in out.collect())
    assert [r.text for r in out.where("doc_id = 3").collect()] == ['as said the token = "<secret>" opens it, once more <secret>']
    mixed = corpus_pipeline.mix_to_weights(spark, out, str(tmp_path))
    assert mixed.columns == [*docs.columns, "mix_copy_"] and mixed.count() > 0
