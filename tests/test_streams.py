"""Streams of open blocks end with their tails."""

import duckdb
from pyspark.sql import functions as F

from intlists.plans import registry
from intlists.streaming import incremental as S

SF = "/root/testdata/sf0.001"


def test_all_blocks_equal_their_sql(spark):
    con = duckdb.connect()
    con.execute(f"create view orders as select * from '{SF}/orders.parquet'")
    got = sorted(tuple(r) for r in registry.queries()["stream_all_blocks"](spark, SF).select("list_id", "block_no", "n", "docs").collect())
    want = sorted(con.execute(registry.oracle_sql()["stream_all_blocks"]).fetchall())
    assert got == want and any(r[2] < 256 for r in got) and sum(r[2] for r in got) == con.execute("select count(*) from orders").fetchone()[0]


def test_tails_of_several_batches_and_of_quiet_lists(spark, tmp_path):
    rows = [(k, i, f"2024-01-{1 + i // 10:02d}") for k, n in ((1, 70), (2, 20), (3, 5)) for i in range(n)]
    frame = spark.createDataFrame(rows, "list_id bigint, d bigint, t string")
    for lo in (0, 40):
        frame.where(f"d >= {lo} and d < {lo + 40}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    for patience in (0, 86_400_000):
        stream = spark.readStream.schema(frame.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")).withColumn("t", F.col("t").cast("timestamp")).withWatermark("t", "1 hour")
        got = S.all_blocks(stream, 32, patience).collect()
        held = {}
        for r in got:
            held.setdefault(r.list_id, []).extend(map(int, r.docs.split(",")))
            assert r.n == len(r.docs.split(","))
        assert {k: sorted(v) for k, v in held.items()} == {k: list(range(n)) for k, n in ((1, 70), (2, 20), (3, 5))}
        assert len({(r.list_id, r.block_no) for r in got}) == len(got)


def test_streams_of_folders_equal_their_sql(spark, tmp_path):
    con = duckdb.connect()
    for name in ("documents", "orders", "events"):
        spark.read.parquet(f"{SF}/{name}.parquet").repartition(3).write.parquet(str(tmp_path / f"{name}.parquet"))
        con.execute(f"create view {name} as select * from '{SF}/{name}.parquet'")
    for name in ("stream_stateless_words", "stream_all_blocks", "stream_dedup"):
        got = registry.queries()[name](spark, str(tmp_path))
        want = con.execute(registry.oracle_sql()[name])
        cols = [c[0] for c in want.description]
        assert sorted(map(tuple, got.select(cols).collect())) == sorted(want.fetchall())
