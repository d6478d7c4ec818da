"""Query-at-a-time searches answer every query of the sample."""

import pytest

from bitsim.plans import catalog, workload

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["full_scan_each_090", "range_each_090", "chain_each_090"])
def test_the_whole_sample_is_answered(spark, name):
    documents = workload.load(spark, SF, "documents").count()
    found = catalog.queries()[name](spark, SF)
    rows = {(r.qid, r.fp_id, r.inter, r.uni) for r in found.collect()}
    assert len({r[0] for r in rows}) == workload.sample_size(documents)  # each query finds itself at least
    batch = catalog.queries()["chain4_080"](spark, SF).where("inter * 10 >= uni * 9")
    assert rows == {(r.qid, r.fp_id, r.inter, r.uni) for r in batch.collect()}


@pytest.mark.parametrize("name", ["full_scan_each_090", "range_each_090", "chain_each_090"])
def test_jobs_do_not_grow_with_the_queries(spark, name, monkeypatch):
    jobs = []
    for n in (2, 12):
        monkeypatch.setattr(workload, "sample_size", lambda rows, n=n: n)
        group = f"{name}-{n}"
        spark.sparkContext.setJobGroup(group, group)
        found = catalog.queries()[name](spark, SF)
        assert len({r.qid for r in found.collect()}) == n
        jobs.append(len(spark.sparkContext.statusTracker().getJobIdsForGroup(group)))
    assert jobs[0] == jobs[1]


@pytest.mark.parametrize("t", ["0.30", "0.70", "1.00"])
def test_one_job_finds_what_a_job_for_each_finds(spark, t):
    from bitsim.operators import chain, full_scan, range_search

    for module, k in ((full_scan, 1), (range_search, 1), (chain, 4)):
        b = catalog.bed(spark, SF, "letter_pairs_400", k)
        asked = b.queries.limit(3).cache()
        db = b.db.cache()
        for empty in (1.0, 0.0):
            got, want = (sorted(map(tuple, module.search_each(db, asked, t, b.plan, empty, engine=e).collect())) for e in ("blocks", "jobs"))
            assert got == want and got
