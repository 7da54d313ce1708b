"""Queries against DuckDB on whole small tables, golden values, plans, skew, robustness."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

from intlists.operators import blocks as B
from intlists.operators import encode as E
from intlists.operators import index as I
from intlists.operators import measures as M
from intlists.operators import postings as P
from intlists.operators import sampling, select
from intlists.plans import registry, tables, workloads

SF = "/root/testdata/sf0.001"
MID = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in os.listdir(SF):
        con.execute(f"create view {t.split('.')[0]} as select * from '{SF}/{t}'")
    return con


SAMPLE = [
    "postings_pages", "postings_turns", "gaps_bucketed_p", "streams_separate", "blocks_cut_s", "block_stats", "targets_period_64", "dict_volume_b8", "dict_by_context",
    "codebook_prefix_b8", "parse_escape_only", "roundtrip_tdict_exhaustive", "roundtrip_tdict_shared", "decode_relational", "index_read_block", "size_optpfor", "size_varint_g8",
    "roundtrip_pef", "roundtrip_clustered_ef", "q_top_k_pruned", "q_bm25", "reorder_by_url", "entropy_values", "w_example_layouts", "join_asof", "win_sessionise", "fn_array",
]


@pytest.mark.parametrize("key", SAMPLE)
def test_query_equals_its_sql(spark, duck, key):
    df = registry.queries()[key](spark, SF)
    names = sorted(df.columns)
    clean = lambda v: round(v, 6) if isinstance(v, float) else v
    got = sorted((tuple(clean(r[c]) for c in names) for r in df.collect()), key=str)
    cur = duck.execute(registry.oracle_sql()[key])
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == names
    want = sorted((tuple(clean(dict(zip(cols, r))[c]) for c in names) for r in cur.fetchall()), key=str)
    assert got == want


def test_every_query_is_registered_once_and_has_a_body():
    q, o = registry.queries(), registry.oracle_sql()
    assert o.keys() <= q.keys() and len(q) > 200 and all(callable(f) for f in q.values())


def test_golden_units(spark):
    """Counts known from an independent computation on sf0.01."""
    for name, want in (("Q", {"docids": (37_435, 37_435), "freqs": (2_596, 2_532)}), ("O", {"docids": (7_193, 7_158), "freqs": (55, 55)})):
        full = B.cut(tables.LISTS[name](spark, MID))[0].cache()
        books = {st: own[0] for st, own in I.train(full, I.Params()).items()}
        for i, method in enumerate(("greedy", "optimal")):
            got = {r.stream: r.u for r in E.parse_units(full, books, method).groupBy("stream").agg(F.sum("units").alias("u")).collect()}
            assert got == {st: w[i] for st, w in want.items()}


def test_golden_targets(spark):
    counts = sampling.count_targets(B.cut(tables.quantities(spark, MID))[0].where("stream = 'docids'"), 16)
    by = {r.len: (r.d, r.o, r.m) for r in counts.groupBy("len").agg(F.count("*").alias("d"), F.sum("freq").alias("o"), F.max("freq").alias("m")).collect()}
    assert by == {1: (112, 51_200, 3_938), 2: (2_640, 25_600, 163), 4: (12_618, 12_800, 3), 8: (6_400, 6_400, 1), 16: (3_200, 3_200, 1)}
    assert select.check_halves(counts).count() == 0


def test_ladder_never_grows(spark):
    got = {}
    for step in ("greedy", "optimal"):
        got[step] = {r.stream: r.payload for r in workloads.ladder(step, spark, SF, "S", 8).collect()}
    for st in got["greedy"]:
        assert got["optimal"][st] <= got["greedy"][st]
    postings = tables.suppliers(spark, SF)
    books = I.build(postings, I.Params(mode="by_context", b=16, narrow=True, size=64, method="optimal"))
    wide = I.build(postings, I.Params(mode="exhaustive", b=16, narrow=True, size=64, method="optimal"), books.books)
    a, b = (M.payload_sizes(x).where("part = 'full'").agg(F.sum("nbytes")).first()[0] for x in (books, wide))
    assert b <= a


@pytest.mark.parametrize("parts", [1, 7, 32])
def test_result_is_independent_of_partitions(spark, parts):
    p = tables.priorities(spark, SF).repartition(parts)
    assert M.verify(I.build(p, I.Params(size=64)), p).count() == 0


def test_codecs_do_not_shuffle_and_scans_are_pruned(spark):
    full = B.cut(tables.priorities(spark, SF))[0]
    from intlists.sources.store import written

    full = written(full)
    books = I.train(full, I.Params())
    plan = E.encode(full, books)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan
    plan = registry.queries()["scan_pushdown"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull" in plan and "l_comment" not in plan
    plan = select.by_frequency(sampling.count_targets(full, 4), 10)._jdf.queryExecution().optimizedPlan().toString()
    assert "WindowGroupLimit" in plan


def test_hot_list_is_split(spark):
    """One list with half of all rows: windows stay inside buckets."""
    rows = spark.range(1, 20_001).selectExpr("0L as list_id", "id * 3 as d", "1L as f").unionByName(spark.range(1, 20_001).selectExpr("1 + id % 500 as list_id", "id as d", "2L as f"))
    got = P.ranked(rows, bucket=1000).agg(F.max("rn").alias("rn"), F.sum("gap").alias("g")).first()
    want = P.to_gaps(rows).agg(F.sum("gap").alias("g")).first()
    assert got.rn == 20_000 and got.g == want.g
    assert M.verify(I.build(rows, I.Params(size=64)), rows).count() == 0


def test_invalid_postings_are_found(spark):
    bad = spark.createDataFrame([(1, 0, 1), (1, 5, 0), (1, 7, 1), (1, 7, 2), (2, 2**32, 1), (2, None, 1), (3, 9, 9)], "list_id bigint, d bigint, f bigint")
    assert P.reject_invalid(bad).count() == 5


def test_empty_and_short_lists(spark):
    none = spark.createDataFrame([], "list_id bigint, d bigint, f bigint")
    assert I.restore(I.build(none, I.Params())).count() == 0
    few = spark.createDataFrame([(1, 2**32 - 1, 1), (2, 1, 7), (2, 2, 2**32 - 1)], "list_id bigint, d bigint, f bigint")
    assert M.verify(I.build(few, I.Params()), few).count() == 0


def test_entry_runs(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 10
