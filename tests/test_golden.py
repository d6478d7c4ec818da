"""Worked examples and published sizes."""

from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from bitsim.config import BitOrder, SlicePlan, Threshold
from bitsim.functions import bits, bounds, similarity
from bitsim.operators import chain, layout
from bitsim.operators.common import as_queries
from bitsim.plans import catalog, metrics, strategy
from bitsim.sources import encode

SF = "/root/testdata/sf0.001"


def packed(spark, rows, plan, order=None, engine="arrow"):
    return encode.pack(encode.from_bitstring(spark.createDataFrame(rows, "fp_id long, bits string")), plan, order, engine)


def test_worked_score(spark):
    plan = SlicePlan(16, 1)
    db = packed(spark, [(1, "1010100111010011")], plan)
    q = as_queries(packed(spark, [(2, "1011110010010001")], plan), plan)
    both = db.crossJoin(q)
    inter = bits.common_ones(["q_s1_w0"], ["s1_w0"])
    uni = similarity.union_ones(inter, F.col("q_ones"), F.col("ones"))
    r = both.select("ones", "q_ones", inter.alias("i"), uni.alias("u"), bits.either_ones(["q_s1_w0"], ["s1_w0"]).alias("o"), similarity.tanimoto(inter, uni).alias("s"), bits.ones_by_table(["s1_w0"]).alias("b")).first()
    assert (r.ones, r.q_ones, r.i, r.u, r.o, r.b) == (9, 8, 6, 11, 11, 9)
    assert r.s == pytest.approx(6 / 11)


def test_worked_bounds(spark):
    t = Threshold.parse("0.75")
    assert (t.num, t.den, bounds.lower_value(7, t), bounds.upper_value(7, t)) == (3, 4, 6, 9)
    assert bounds.lower_value(100, Threshold.parse("0.07")) == 7
    rows = spark.range(0, 2049, 37).select(F.col("id").cast("int").alias("o"))
    for value in ("0.07", "0.14", "0.55", "0.67", "0.81", "1.00", "0.70", "1/3"):
        t, exact = Threshold.parse(Fraction(value)), Fraction(value)
        for r in rows.select("o", bounds.lower(F.col("o"), t).alias("lo"), bounds.upper(F.col("o"), t).alias("hi")).collect():
            assert r.lo == -(-(r.o * exact) // 1) and r.hi == (r.o / exact) // 1


def test_worked_order(spark):
    freq = [6, 1, 5, 5, 4, 3, 3, 7, 8, 4, 2, 5, 3, 0, 4, 5]
    want = [9, 8, 1, 3, 4, 12, 16, 5, 10, 15, 6, 7, 13, 11, 2, 14]
    assert [o + 1 for o in BitOrder.densest_first(freq).old_order] == want
    df = layout.bit_order(spark.createDataFrame(list(enumerate(freq)), "pos int, freq long"))
    assert [r.old_pos + 1 for r in df.orderBy("new_pos").collect()] == want
    with pytest.raises(ValueError):
        BitOrder((0, 0, 1))


def test_worked_search(spark):
    made_up = [encode.from_bitstring(spark.createDataFrame(rows, "fp_id long, bits string")) for rows in (catalog.TOY, [(0, catalog.TOY_QUERY)])]
    assert [tuple(r) for r in catalog.worked_example(*made_up).collect()] == [(2, 7, 8, 5, 2)]
    sparse = encode.from_bitstring(spark.createDataFrame(catalog.TOY, "fp_id long, bits string"))
    plan = SlicePlan(16, 2)
    db, order = layout.prepare(sparse, plan)
    assert [o + 1 for o in order.old_order] == [9, 8, 1, 3, 4, 12, 16, 5, 10, 15, 6, 7, 13, 11, 2, 14]
    assert [r.fp_id for r in layout.sort_by_ones(db, 1).collect()] == [4, 5, 6, 2, 3, 1, 8, 7]
    assert {r.fp_id: (r.c1, r.c2) for r in db.collect()} == {4: (4, 1), 5: (2, 4), 6: (5, 2), 2: (7, 1), 3: (4, 4), 1: (8, 1), 8: (7, 3), 7: (8, 4)}
    q = as_queries(packed(spark, [(0, catalog.TOY_QUERY)], plan, order), plan)
    num, den = chain.partial(plan, 1)
    bound = {r.fp_id: Fraction(r.n, r.d) for r in db.crossJoin(q).select("fp_id", num.alias("n"), den.alias("d")).collect()}
    assert (bound[5], bound[6], bound[2], bound[3], bound[1]) == (Fraction(2, 11), Fraction(5, 9), Fraction(7, 8), Fraction(4, 11), Fraction(7, 9))
    half = SlicePlan(16, 2)
    bytes_read = metrics.volume("chain", half, db, q, "3/4").first().bytes
    assert bytes_read == 7 * metrics.row_bytes(16) / 2
    ranged = metrics.volume("range", half, db, q, "3/4").first().bytes
    full = metrics.volume("full", half, db, q).first().bytes
    assert (round(full / bytes_read, 2), round(ranged / bytes_read, 2)) == (2.29, 1.43)


def test_published_sizes():
    n, m, mib = 19_501_867, 881, 1 << 20
    assert (metrics.row_bytes(m), metrics.tier2_bytes(2), metrics.tier2_bytes(4)) == (112, 10, 14)
    for method, k, want in (("full", 1, 2083), ("range", 1, 2194), ("chain", 2, 2269), ("chain", 4, 2343)):
        assert abs(metrics.index_bytes(method, n, m, k) / mib - want) < 1
    assert abs(metrics.index_bytes("inverted", n, m, mean_ones=139.71) / mib - 10_394) < 1
    assert round(n * 10 / mib) == 186 and int(n * 14 / mib) == 260
    assert metrics.break_even(100, 20, 10, 10) == 100 and metrics.break_even(1, 1, 2, 1) == float("inf")


def test_choice_of_k():
    assert [strategy.choose_k(t, "disk") for t in ("1.00", "0.80", "0.79", "0.70")] == [4, 4, 2, 2]
    assert strategy.choose_k("0.70") == 4
    with pytest.raises(ValueError):
        strategy.choose_k("0.70", "tape")


def test_thresholds():
    for bad in (-1, 1.5, "2"):
        with pytest.raises(ValueError):
            Threshold.parse(bad)
    assert Threshold.parse(0.07) == Threshold(7, 100)


def test_encoder_checksums(spark):
    df = encode.letter_pairs(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    r = df.select("fp_id", F.explode("positions").alias("p")).agg(F.count("*"), F.sum("p"), F.sum(F.col("p") * F.col("fp_id"))).first()
    assert tuple(r) == (139_399, 42_763_792, 21_113_734_523)
    word = spark.createDataFrame([(1, "The the")], "doc_id long, text string")
    assert encode.hashed_words(word, 881).first().positions == [41]


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_the_worked_example_reads_a_table(spark, sf):
    import duckdb

    sf_dir = f"/root/testdata/{sf}"
    found = catalog.toy_example(spark, sf_dir)
    assert any("embeddings" in f for f in found.inputFiles())
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{sf_dir}/embeddings.parquet'")
    want = con.execute(catalog.oracle_sql()["toy_example"]).fetchall()
    assert sorted(map(tuple, found.collect())) == sorted(want) and len(want) >= 1
