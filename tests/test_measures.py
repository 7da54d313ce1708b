"""Workloads measure complete indexes."""

from pyspark.sql import functions as F

from intlists.baselines import registry
from intlists.operators import blocks as B
from intlists.operators import encode as E
from intlists.operators import index as I
from intlists.operators import measures as M
from intlists.operators import sampling
from intlists.plans import tables, workloads

SF = "/root/testdata/sf0.001"


def test_speed_counts_tails_dictionaries_and_access(spark):
    points = workloads.codec_speed(spark, SF)
    assert points.groupBy("codec").count().where("count <> 2").count() == 0  # both streams
    got = {r.codec: r for r in workloads.both_streams(points).collect()}
    assert got.keys() == {*registry.CODECS, "ans_ctx", *(f"tdict_b{b}_w{w}{m}" for b in (8, 16) for w in (8, 16) for m in ("", "_optimal"))}
    rows = B.split_streams(B.cut_both(tables.suppliers(spark, SF))).agg(F.count("*").alias("blocks"), F.sum("n").alias("ints"), F.sum(F.when(F.col("n") < 256, F.col("n")).otherwise(0)).alias("tails")).first()
    for codec, r in got.items():
        assert r.size == r.payload + r.tails + r.dictionary + r.access and r.access == M.ACCESS * rows.blocks
        assert (r.dictionary > 0) == (codec in ("ans_ctx",) or codec.startswith("tdict"))
    assert rows.tails and got["raw32"].tails == 4 * rows.tails and got["raw32"].payload + got["raw32"].tails == 4 * rows.ints


def test_kernel_runs_over_all_blocks(spark):
    from pyspark.sql import Window

    rows = spark.range(5000 * 32).select((F.col("id") % 5000).alias("list_id"), F.col("id").alias("d"), F.lit(1).cast("bigint").alias("f")).withColumn("d", F.row_number().over(Window.partitionBy("list_id").orderBy("d")).cast("bigint") * 3)
    index = I.build(rows, I.Params(size=32, width=4))
    codes = {r.stream: (r.n, r.c, r.p) for r in index.full.groupBy("stream").agg(F.sum("n").alias("n"), F.sum("codes").alias("c"), F.sum(F.col("units") - F.col("codes")).alias("p")).collect()}
    for copy in ("flat", "constant", "variable"):
        got = M.kernel_seconds(index, "rectangular", copy)
        for st, t in got.items():
            assert t["ints"] == 5000 * 32 and (t["ints"], t["codes"], t["patches"]) == codes[st] and t["seconds"] > 0


def test_sizes_of_many_books_equal_their_payloads(spark):
    postings = spark.createDataFrame([(k, 1 + i * (1 + k % 3) + i // 5, 1 + (i * k) % 70_000) for k in range(6) for i in range(70)], "list_id bigint, d bigint, f bigint")
    full = B.split_streams(B.cut_both(postings, 16)).where("n = 16")
    counts = sampling.count_targets(full, 16, size=16)
    made = []
    for b, width in ((8, 4), (12, 8), (16, 16)):
        p = I.Params(b=b, width=width, size=16, score="volume")
        made.append(I.train(full, p, counts))
        assert [made[-1][st][0].targets for st in ("docids", "freqs")] == [I.train(full, p)[st][0].targets for st in ("docids", "freqs")]
    got = {(r.number, r.stream): (r.ints, r.nbytes) for r in E.sizes(full, [{st: x[0] for st, x in own.items()} for own in made]).collect()}
    for i, own in enumerate(made):
        for r in E.encode(full, own).groupBy("stream").agg(F.sum("n").alias("n"), F.sum("nbytes").alias("b")).collect():
            assert got.pop((i, r.stream)) == (r.n, r.b)
    assert not got


def test_reordering_counts_gaps_of_terms(spark, monkeypatch):
    """Gamma bits of each order from the blocks that are cut anyway: no window over the postings of terms."""
    from intlists.functions import columns as C
    from intlists.operators import postings as P

    with monkeypatch.context() as m:
        m.setattr(P, "to_gaps", None)
        got = {r.order: (r.postings, r.gamma_bits) for r in workloads.reordering(spark, SF).collect()}
    natural = tables.documents(spark, SF)
    n, bits = P.to_gaps(natural, "term").agg(F.count("*"), F.sum(2 * C.bit_length32("gap") - 1)).first()
    assert got["natural"] == (n, bits) and {x[0] for x in got.values()} == {n}
