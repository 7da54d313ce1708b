"""Bisection from the driver's numbers, by joins and in one task, on the same documents."""

import numpy as np

from intlists.operators import reorder


def test_ways_of_halving_agree(spark):
    rng = np.random.default_rng(6)
    rows = [(f"t{t}", int(7 * d + 3)) for d in range(60) for t in {*rng.integers(0, 12, 5).tolist(), 20 + d % 3, 100 + d}]
    postings = spark.createDataFrame(rows, "term string, d bigint")
    jobs = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("numbers", "")
    own = {tuple(r) for r in reorder.bisect(postings, local=16, leaf=4).collect()}
    few = len(jobs.getJobIdsForGroup("numbers"))
    spark.sparkContext.setJobGroup("joins", "")
    assert own == {tuple(r) for r in reorder.bisect(postings, local=16, leaf=4, held=0).collect()}
    assert few < len(jobs.getJobIdsForGroup("joins"))
    spark.sparkContext.setJobGroup("", "")
    assert own == {tuple(r) for r in reorder.bisect(postings, local=64, leaf=4).collect()}
    assert sorted(o for _, o in own) == list(range(1, 61))
