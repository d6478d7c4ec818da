"""Every method returns the full scan's answers; bounds, measures and edge rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitsim.config import BitOrder, SlicePlan
from bitsim.functions import similarity
from bitsim.operators import chain, full_scan, index, inverted, layout, range_search, selfjoin, topk
from bitsim.operators.common import as_queries, in_blocks
from bitsim.plans import metrics, stats, strategy, workload
from bitsim.sources import encode

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((r.qid, r.fp_id, r.inter, r.uni, round(r.score, 9)) for r in df.collect())


@pytest.fixture(scope="module")
def edges(spark):
    """Made-up rows: empty twice, full, single bits, duplicates, pairs at and just below 0.70."""
    m = 100
    sets = [[], [], list(range(m)), [0], [63], [m - 1], [1, 2, 3], [1, 2, 3], list(range(10)), list(range(7)), list(range(69)), list(range(100)), list(range(70))]
    return spark.createDataFrame([(i, s) for i, s in enumerate(sets)], "fp_id long, positions array<int>").withColumn("ones", F.size("positions")), m, sets


@pytest.mark.parametrize("empty", [1.0, 0.0])
@pytest.mark.parametrize("k", [1, 2, 3, 7])
def test_edge_rows(spark, edges, k, empty):
    sparse, m, sets = edges
    plan = SlicePlan(m, k)
    db, order = layout.prepare(sparse, plan)
    queries = as_queries(db, plan)
    asked = sparse.withColumnRenamed("fp_id", "qid")
    for t in ("1.00", "0.70", "0.69"):
        from fractions import Fraction

        want = []
        for i, a in enumerate(sets):
            for j, b in enumerate(sets):
                inter, uni = len(set(a) & set(b)), len(set(a) | set(b))
                if (uni and Fraction(inter, uni) >= Fraction(t)) or (not uni and empty):
                    want.append((i, j, inter, uni, round(inter / uni, 9) if uni else empty))
        assert rows(full_scan.search(db, queries, t, plan, empty)) == sorted(want)
        assert rows(range_search.search(db, queries, t, plan, empty)) == sorted(want)
        assert rows(range_search.search(db, queries, t, plan, empty, join="theta")) == sorted(want)
        assert rows(chain.search(db, queries, t, plan, empty)) == sorted(want)
        if k in (1, 3):
            slices = [db.select("fp_id", "ones", *(plan.counts if j == 0 else []), *plan.word_columns[j]) for j in range(k)]
            assert rows(chain.search_split(slices, queries, t, plan, empty)) == sorted(want)
            assert rows(inverted.search(inverted.build(sparse), sparse, asked, t, m, empty)) == sorted(want)
    with pytest.raises(ValueError):
        chain.search(db, queries, 0, plan)
    assert full_scan.search(db, queries, 0, plan).count() == len(sets) ** 2
    none = queries.where("qid < 0")
    assert chain.search(db, none, "0.70", plan).count() == 0 and range_search.search_each(db, none, "0.70", plan).count() == 0


@pytest.mark.parametrize("encoder", ["letter_pairs", "sign_bits", "hour_of_week"])
def test_methods_agree(spark, encoder):
    sparse, m = workload.sparse(spark, SF, encoder)
    sparse = sparse.persist()
    for t in ("0.95", "0.70", "0.50"):
        flat = SlicePlan(m, 1)
        base, _ = layout.prepare(sparse, flat, rearrange=False)
        want = rows(full_scan.search(base, as_queries(workload.sample_queries(base, 12), flat), t, flat))
        assert want
        for k, rearrange in ((2, True), (4, True), (4, False)):
            plan = SlicePlan(m, k)
            db, _ = layout.prepare(sparse, plan, rearrange=rearrange)
            queries = as_queries(workload.sample_queries(db, 12), plan)
            assert rows(chain.search(db, queries, t, plan)) == want
            assert rows(chain.search(db, queries, t, plan, prefilter_tier2=True)) == want
        asked = workload.sample_queries(sparse, 12).withColumnRenamed("fp_id", "qid")
        for codec in ("plain", "varbyte", "parquet_delta"):
            assert rows(inverted.search_parts(inverted.build(sparse, 2, codec), sparse, asked, t, m, 2, codec=codec)) == want
        assert rows(inverted.search(inverted.build(sparse), sparse, asked, t, m, range_filter=True)) == want
    sparse.unpersist()


def test_bounds_never_rise(spark):
    sparse, m = workload.sparse(spark, SF, "letter_pairs")
    for k in (2, 4, 8):
        plan = SlicePlan(m, k)
        db, _ = layout.prepare(sparse, plan)
        assert metrics.bound_violations(db, as_queries(db, plan), plan).count() == 0


def test_fragments_and_filtration(spark):
    sparse, m = workload.sparse(spark, "/root/testdata/sf0.01", "letter_pairs")
    for k, want in ((2, [460_360, 48_260]), (4, [460_360, 93_470, 48_212, 46_914])):
        plan = SlicePlan(m, k)
        db, _ = layout.prepare(sparse, plan)
        assert metrics.fragment_totals(db, as_queries(db, plan), "0.80", plan) == want
    drop = metrics.filtration(spark.createDataFrame([(1, 1, 10), (1, 2, 4)], "qid long, slice int, n long")).orderBy("slice").collect()
    assert drop[0].dropped == pytest.approx(0.6) and drop[1].dropped is None


def test_each_and_blocks(spark):
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    plan = SlicePlan(m, 4)
    db, _ = layout.prepare(sparse, plan)
    queries = as_queries(workload.sample_queries(db, 6), plan)
    want = rows(chain.search(db, queries, "0.70", plan))
    for module in (chain, full_scan, range_search):
        assert rows(module.search_each(db, queries, "0.70", plan)) == want
    got = in_blocks(queries, lambda qs: chain.search(db, qs, "0.70", plan), block=2)
    assert rows(got) == want


def test_self_join_and_neighbours(spark):
    sparse, m = workload.sparse(spark, SF, "letter_pairs")
    plan = SlicePlan(m, 4)
    db, _ = layout.prepare(sparse, plan)
    db = db.persist()
    queries = as_queries(db, plan)
    every = full_scan.search(db, queries, "0.80", plan)
    assert rows(selfjoin.pairs(db, "0.80", plan)) == rows(every.where("qid < fp_id"))
    linked = {r.qid for r in every.where("qid <> fp_id").collect()}
    assert {r.fp_id for r in selfjoin.isolated(db, "0.80", plan).collect()} == {r.fp_id for r in db.select("fp_id").collect()} - linked
    few = as_queries(workload.sample_queries(db, 5), plan)
    want = topk.rank(full_scan.search(db, few, 0, plan), 3)
    key = lambda d: sorted((r.qid, r["rank"], r.fp_id) for r in d.collect())
    assert key(topk.search(db, few, 3, plan)) == key(want)
    families = few.select("qid", F.lit(1).alias("family"))
    best = {r.fp_id: r.score for r in chain.search_family(db, few, families, "0.80", plan).collect()}
    truth = full_scan.search(db, few, "0.80", plan).groupBy("fp_id").agg(F.max("score").alias("s")).collect()
    assert best == pytest.approx({r.fp_id: r.s for r in truth})
    db.unpersist()


@pytest.mark.parametrize("name", list(similarity.MEASURES))
def test_other_measures(spark, name):
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    plan = SlicePlan(m, 4)
    db, _ = layout.prepare(sparse, plan)
    queries = as_queries(workload.sample_queries(db, 8), plan)
    measure = similarity.MEASURES[name]
    every = full_scan.search(db, queries, 0, plan).join(db.select("fp_id", "ones"), "fp_id").join(queries.select("qid", "q_ones"), "qid")
    want = {(r.qid, r.fp_id) for r in every.where(measure(F.col("inter"), F.col("q_ones"), F.col("ones"), m) >= 0.75).collect()}
    got = {(r.qid, r.fp_id) for r in chain.search_measure(db, queries, 0.75, plan, measure).collect()}
    assert got == want and want


def test_invariants(spark):
    sparse, m = workload.sparse(spark, SF, "hashed_words_881")
    plan = SlicePlan(m, 4)
    db, order = layout.prepare(sparse, plan)
    from bitsim.functions import bits

    bad = db.where((F.col("c1") + F.col("c2") + F.col("c3") + F.col("c4") != F.col("ones")) | (bits.ones(plan.all_words) != F.col("ones")))
    assert bad.count() == 0
    t1 = index.tier1(db, m).collect()
    assert len(t1) == m + 1 and sum(r.n for r in t1) == db.count()
    freq = layout.bit_frequencies(sparse, m)
    assert {tuple(r) for r in freq.collect()} == {tuple(r) for r in layout.bit_frequencies(sparse, m, engine="sql").collect()}
    after = [r.freq for r in stats.column_profile(freq, order).orderBy("place").collect()]
    assert after == sorted(after, reverse=True)
    sampled, _ = layout.prepare(sparse, plan, sample=0.3)
    a = as_queries(workload.sample_queries(db, 5), plan)
    b = as_queries(workload.sample_queries(sampled, 5), plan)
    assert rows(chain.search(db, a, "0.70", plan)) == rows(chain.search(sampled, b, "0.70", plan))


def test_engines_and_sources_agree(spark, edges, tmp_path):
    sparse, m, sets = edges
    order = BitOrder(tuple(np.random.default_rng(0).permutation(m).tolist()))
    for k in (1, 3):
        plan = SlicePlan(m, k)
        assert sorted(map(tuple, encode.pack(sparse, plan, order).collect())) == sorted(map(tuple, encode.pack(sparse, plan, order, "sql").collect()))
    back = encode.from_int32_words(encode.to_int32_words(sparse, m))
    assert {r.fp_id: r.positions for r in back.collect()} == dict(enumerate(sets))
    from bitsim.sources import io

    text = ["".join("1" if p in s else "0" for p in range(m)) for s in sets]
    (tmp_path / "a.csv").write_text("".join(f"{i},{t}\n" for i, t in enumerate(text)))
    (tmp_path / "a.txt").write_text("".join(f"{i} {int(t, 2):0{m // 4}x}\n" for i, t in enumerate(text)))
    sparse.select("fp_id", "positions").write.json(str(tmp_path / "j"))
    for df in (io.read_bitstrings(spark, str(tmp_path / "a.csv")), io.read_hex(spark, str(tmp_path / "a.txt")), io.read_positions(spark, str(tmp_path / "j"))):
        assert {r.fp_id: r.positions for r in df.collect()} == dict(enumerate(sets))


def test_gap_codec():
    rng = np.random.default_rng(2)
    for n in (0, 1, 5, 1000):
        ids = np.unique(rng.integers(0, 1 << 40, n))
        assert (inverted.decode_gaps(inverted.encode_gaps(ids)) == ids).all()
    assert len(inverted.encode_gaps(np.arange(1, 101))) == 100


def test_accuracy_and_cost(spark):
    a = spark.createDataFrame([(1, 1), (1, 2), (1, 3)], "qid long, fp_id long")
    b = spark.createDataFrame([(1, 1), (1, 2), (1, 4), (1, 5)], "qid long, fp_id long")
    r = metrics.accuracy(a, b).first()
    assert (r.found, r.true, r.missing, r.extra, r.recall, r.precision) == (3, 4, 2, 1, 0.5, pytest.approx(2 / 3))
    sparse, m = workload.sparse(spark, SF, "letter_pairs_400")
    beds = {k: layout.prepare(sparse, SlicePlan(m, k))[0] for k in (2, 4)}
    qs = {k: as_queries(workload.sample_queries(db, 10), SlicePlan(m, k)) for k, db in beds.items()}
    best = strategy.choose_k_by_cost(beds, qs, "0.80", {k: SlicePlan(m, k) for k in beds}, sample=0.9)
    assert len(best) == 4 and best[0].volume <= best[-1].volume
    found = strategy.search_auto(beds, qs, "0.75", {k: SlicePlan(m, k) for k in beds})
    assert found.count() >= 10
    seen, note = metrics.spark_cost(found)
    seen.count()
    assert note.get["rows"] == found.count()


def test_wide_fingerprints_take_bounded_memory(spark):
    """60,000 bits with 30 ones each: packing 10,000 rows at once took 600 MB, 65,536 rows of words 490 MB."""
    import tracemalloc

    import pyarrow as pa

    from bitsim.config import SlicePlan
    from bitsim.operators import blocks
    from bitsim.sources import encode

    class Caught:
        def select(self, *columns):
            return self

        def mapInArrow(self, run, schema):
            return run

    plan, n, rng = SlicePlan(60_000, 2), 10_000, np.random.default_rng(3)
    at = np.sort(rng.integers(0, 2_000, (n, 30)) + np.arange(30) * 2_000, axis=1).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(np.arange(0, 30 * n + 1, 30, dtype=np.int32)), pa.array(at.ravel()))
    batch = pa.RecordBatch.from_arrays([pa.array(np.arange(n)), lists], ["fp_id", "positions"])
    run = encode.pack(Caught(), plan)
    tracemalloc.start()
    ones = rows = 0
    for block in blocks.gathered(run([batch]), plan):
        ones += int(np.bitwise_count(block.words).sum())
        rows += len(block)
        assert (block.counts.sum(0) == block.ones).all()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == n and ones == 30 * n and peak < 250 << 20


def test_similar_parts_are_found_by_lists(spark):
    from bitsim.plans import catalog

    sf = "/root/testdata/sf0.001"
    want = catalog._chain("part_suppliers", "0.50", 2)(spark, sf).collect()
    assert sorted(map(tuple, catalog.queries()["similar_parts"](spark, sf).collect())) == sorted(map(tuple, want)) and want


def test_postings_meet_queries_without_a_row_for_each_meeting(spark, monkeypatch):
    from bitsim.operators import inverted
    from bitsim.plans import workload

    sparse, m = workload.sparse(spark, "/root/testdata/sf0.001", "letter_pairs_400")
    sparse = sparse.unionByName(spark.createDataFrame([(-1, [], 0), (-2, [], 0)], sparse.schema)).cache()
    asked = sparse.where("fp_id < 12").withColumnRenamed("fp_id", "qid")
    ones = sparse.select("fp_id", "ones")
    for codec in ("plain", "varbyte"):
        postings = inverted.build(sparse, codec=codec).repartition(5)
        for t, empty in (("0.30", 1.0), ("0.75", 0.0)):
            found = inverted.search(postings, ones, asked, t, m, empty, codec=codec)
            assert "BroadcastHashJoin" not in found._jdf.queryExecution().executedPlan().toString()
            want = sorted(map(tuple, inverted.search(postings, ones, asked, t, m, empty, codec=codec, engine="sql").collect()))
            assert sorted(map(tuple, found.collect())) == want and want
    # cells that hold more ids than a chunk may
    cells = inverted.gathered_lists(inverted.build(sparse), ones, m, 1, rows=16)
    assert cells.count() == -(-sparse.count() // 16)
    found = inverted.search_lists(cells, asked, "0.30", m, rows=16)
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, inverted.search(inverted.build(sparse), ones, asked, "0.30", m, engine="sql").collect()))
