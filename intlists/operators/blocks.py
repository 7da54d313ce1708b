"""Streams, blocks of exactly B integers, and tails."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from intlists.operators import postings as P
from intlists.schemas import BLOCK


def to_streams(postings: DataFrame, mode: str = "separate") -> DataFrame:
    """separate: stream, list_id, pos, d, v with one row a value; posting: both values
    in one row; block: as posting, cut into blocks later (see cut_both)."""
    rows = P.ranked(postings).select("list_id", F.col("rn").alias("pos"), "d", "gap", "f")
    if mode != "separate":
        return rows
    return rows.select("list_id", "pos", "d", F.expr("stack(2, 'docids', gap, 'freqs', f) as (stream, v)")).select("stream", "list_id", "pos", "d", "v")


def cut_both(postings: DataFrame, size: int = BLOCK, bucket: int = P.BUCKET) -> DataFrame:
    """Block-interleaved: one row a block with gaps and freqs, at most `size` values gathered."""
    rows = P.ranked(postings, bucket=bucket).withColumn("block_no", F.floor((F.col("rn") - 1) / size))
    rows = rows.groupBy("list_id", "block_no").agg(F.array_sort(F.collect_list(F.struct("rn", "d", "gap", "f"))).alias("x"))
    first, last = F.get("x", F.lit(0)), F.element_at("x", -1)
    return rows.select(
        "list_id", "block_no", F.size("x").alias("n"), (first["d"] - first["gap"]).alias("base"), last["d"].alias("last"),
        F.col("x.gap").alias("gaps"), F.col("x.f").alias("freqs"),
    )


def split_streams(both: DataFrame) -> DataFrame:
    """Block rows of cut_both as one row a stream."""
    rows = both.select("list_id", "block_no", "n", "base", "last", F.inline(F.array(F.struct(F.lit("docids").alias("stream"), F.col("gaps").alias("vals")), F.struct(F.lit("freqs").alias("stream"), F.col("freqs").alias("vals")))))
    return rows.select("stream", "list_id", "block_no", "n", "base", "last", "vals")


def zip_streams(rows: DataFrame, documents: bool = False) -> DataFrame:
    """list_id, d, f of decoded block rows of both streams. One aggregation brings the two
    rows of a block together, so whatever made the rows runs once. With `documents`,
    the rows of docids hold documents already; else running sums make them."""
    both = rows.groupBy("list_id", "block_no").agg(F.max("base").alias("base"), F.collect_list(F.struct("stream", "vals")).alias("x"))
    of = lambda stream: F.filter("x", lambda y: y["stream"] == stream)[0]["vals"]
    both = both.select("list_id", "block_no", "base", of("docids").alias("d"), of("freqs").alias("f"))
    if documents:
        return both.select("list_id", F.inline(F.arrays_zip("d", "f")))
    both = both.select("list_id", "block_no", "base", F.posexplode(F.arrays_zip("d", "f")).alias("pos", "x"))
    w = Window.partitionBy("list_id", "block_no").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return both.select("list_id", (F.col("base") + F.sum("x.d").over(w)).alias("d"), F.col("x.f").alias("f"))


def cut(postings: DataFrame, size: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """Full blocks and tails, one row a stream each."""
    rows = split_streams(cut_both(postings, size))
    return rows.where(F.col("n") == size), rows.where(F.col("n") < size)


def stats(blocks: DataFrame) -> DataFrame:
    """Adds largest, smallest, lower median, sum, ones and the longest run of ones."""
    v = F.col("vals")
    run = F.aggregate(
        v, F.struct(F.lit(0).alias("now"), F.lit(0).alias("best")),
        lambda a, x: F.struct(F.when(x == 1, a["now"] + 1).otherwise(0).alias("now"), F.greatest(a["best"], F.when(x == 1, a["now"] + 1).otherwise(0)).alias("best")),
        lambda a: a["best"],
    )
    return blocks.withColumns({
        "vmax": F.array_max(v), "vmin": F.array_min(v), "vmed": F.element_at(F.array_sort(v), F.floor((F.size(v) + 1) / 2).cast("int")),
        "vsum": F.aggregate(v, F.lit(0).cast("bigint"), lambda a, x: a + x), "ones": F.size(F.filter(v, lambda x: x == 1)), "longest_run": run,
    })
