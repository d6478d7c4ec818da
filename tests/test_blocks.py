"""The block loop against the join forms, and what it reads of each slice."""

import numpy as np
import pytest

from bitsim.config import SlicePlan, Threshold
from bitsim.operators import blocks, chain, full_scan, layout, range_search, topk
from bitsim.operators.common import as_queries
from bitsim.plans import metrics, workload
from bitsim.sources import encode

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def sparse(spark):
    return workload.sparse(spark, SF, "letter_pairs")[0].persist()


@pytest.mark.parametrize("k", [1, 4])
def test_blocks_and_joins_agree(spark, sparse, k):
    plan = SlicePlan(729, k)
    db, _ = layout.prepare(sparse, plan)
    db = db.persist()
    queries = as_queries(db.where("fp_id % 5 = 0"), plan)
    packed = blocks.pack(layout.sort_by_ones(db, 3), plan, 50)
    for t in ("1.00", "0.6"):
        want = rows_of(chain.search(db, queries, t, plan, engine="sql"))
        assert want == rows_of(range_search.search(db, queries, t, plan, join="equi"))
        for found in (chain.search(db, queries, t, plan), chain.search(packed, queries, t, plan), chain.search(db, queries, t, plan, prefilter_tier2=True), range_search.search(packed, queries, t, plan), full_scan.search(packed, queries, t, plan)):
            assert rows_of(found) == want
        assert rows_of(metrics.fragments(db, queries, t, plan)) == rows_of(metrics.fragments(db, queries, t, plan, engine="sql"))
    assert full_scan.search(db, queries, 0, plan).count() == db.count() * queries.count()


def matrix(bits, plan):
    n = len(bits)
    words, counts, at = [], [], 0
    for j in range(plan.k):
        own = bits[:, at : at + plan.bits(j)]
        at += plan.bits(j)
        counts.append(own.sum(1).astype(np.int16))
        wide = np.zeros((n, plan.words(j) * 64), np.uint8)
        wide[:, : own.shape[1]] = own
        words.append(np.packbits(wide, axis=1, bitorder="little").view(np.uint64))
    return blocks.Matrix(np.arange(n), bits.sum(1).astype(np.int64), np.stack(counts), np.ascontiguousarray(np.concatenate(words, 1).T))


@pytest.mark.parametrize("dense", [0.0, 0.4, 1.1])
def test_later_slices_are_read_for_survivors_only(dense):
    plan, rng = SlicePlan(200, 4), np.random.default_rng(3)
    bits = rng.random((40, plan.m)) < rng.random((40, 1)) * np.linspace(1, 0, plan.m)
    near = bits[rng.integers(0, 40, 300)] ^ (rng.random((300, plan.m)) < rng.random((300, 1)) * 0.2)
    rows, asked = matrix(near, plan), matrix(bits, plan)
    kernel = blocks.Kernel(plan, asked, 3, 5, dense=dense, counting=True)
    found = {(int(r), int(q)) for x in kernel.search(rows) for r, q in zip(x[0], x[1], strict=True)}
    common = np.array([[[np.bitwise_count(rows.words[w, r] & asked.words[w, q]) for w in range(4)] for q in range(40)] for r in range(300)], np.int64)
    least = np.minimum(rows.counts.T[:, None, :], asked.counts.T[None, :, :])
    sides = rows.ones[:, None] + asked.ones[None, :]
    alive = (rows.ones[:, None] * 5 >= asked.ones[None, :] * 3) & (asked.ones[None, :] * 5 >= rows.ones[:, None] * 3)
    for j in range(4):
        assert kernel.read[j] == alive.sum()  # the method's reads: pairs that all earlier slices kept
        assert (kernel.per_query[j] == alive.sum(0)).all()
        if dense > 1:  # gathered: nothing else is touched
            assert kernel.touched[j] == kernel.read[j]
        top = common[:, :, : j + 1].sum(2) + least[:, :, j + 1 :].sum(2)
        alive &= top * 8 >= sides * 3
    assert found == {(int(r), int(q)) for r, q in zip(*np.nonzero(alive), strict=True)}
    assert kernel.touched[0] == kernel.read[0] > kernel.read[1] > kernel.read[3] > 0


def test_queries_in_several_passes(spark, sparse, monkeypatch):
    plan = SlicePlan(729, 4)
    db, _ = layout.prepare(sparse, plan)
    queries = as_queries(db, plan)
    want = rows_of(chain.search(db, queries, "0.9", plan))
    whole = blocks.query_blocks
    monkeypatch.setattr(blocks, "query_blocks", lambda q, p: whole(q, p, 30))
    assert rows_of(chain.search(db, queries, "0.9", plan)) == want


def test_best_rows(spark, sparse):
    plan = SlicePlan(729, 4)
    db, _ = layout.prepare(sparse.unionByName(encode.from_positions(spark.createDataFrame([(10**6, []), (10**6 + 1, [3])], "fp_id long, positions array<int>"))), plan)
    queries = as_queries(db.where("fp_id % 9 = 0 or fp_id >= 1000000"), plan)
    for n in (1, 4, 10_000):
        want = topk.rank(full_scan.search(db, queries, 0, plan, engine="sql"), n)
        assert rows_of(topk.search(db, queries, n, plan)) == rows_of(want)


def test_letter_pairs_of_both_engines(spark):
    texts = ["", None, "a", "ab", " ab", "Ab  c!", "x" * 5, "1a2b", "Zz-zZ", "été à l'œuvre", "Kelvin", "日本 ab", "a b " * 4000]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(2)
    for chars in (None, 3):
        assert rows_of(encode.letter_pairs(docs, chars=chars)) == rows_of(encode.letter_pairs(docs, chars=chars, engine="sql"))


def test_broken_bounds_are_found_without_a_join(spark):
    from pyspark.sql import functions as F

    from bitsim.operators.common import as_queries
    from bitsim.plans import metrics, workload

    sparse, m = workload.sparse(spark, "/root/testdata/sf0.001", "letter_pairs_400")
    plan = SlicePlan(m, 4)
    db = layout.prepare(sparse, plan)[0].cache()
    queries = as_queries(workload.sample_queries(db, 20), plan)
    low = db.withColumn("c2", F.when(F.col("fp_id") % 3 == 0, F.col("c2") - 9).otherwise(F.col("c2")).cast("int"))  # counts that are not those of the words
    none = low.withColumns({c: F.lit(0) for c in plan.counts})
    for rows in (db, low, none):
        found = metrics.bound_violations(rows, queries, plan)
        assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
        want = {tuple(r) for r in metrics.bound_violations(rows, queries, plan, engine="sql").collect()}
        assert {tuple(r) for r in found.collect()} == want
        assert bool(want) == (rows is not db)
