"""Counting candidate targets by interval sampling.

At every sample point one slice of each length 1, 2, 4 .. width is taken and its
count raised by period / length. Exhaustive sampling tiles blocks with each
length and counts 1. Slices never leave a block.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.functions import columns as C
from intlists.operators.ordering import running


def lengths(width: int) -> list[int]:
    return [1 << k for k in range(width.bit_length())]


def _tiles(blocks: DataFrame, width: int, period, by: list[str]) -> DataFrame:
    """by, len, target, w: one row a sampled slice."""
    def of_length(n: int):
        weight = 1 if period == "exhaustive" else period // n
        return F.transform(C.tiles("vals", n, n if period == "exhaustive" else period), lambda t: F.struct(F.lit(n).alias("len"), t.alias("target"), F.lit(weight).cast("bigint").alias("w")))

    # Sample points may be sparse: only their slices are made.
    parts = [of_length(n) for n in lengths(width)]
    return blocks.select(*by, F.inline(F.concat(*parts)))


def sparse_blocks(blocks: DataFrame, period: int, size: int) -> DataFrame:
    """For periods beyond a block: the blocks that hold a sample point. Points lie at
    uniform intervals on the concatenated full blocks of a stream, lists in order of
    their ids, so lists shorter than a period are sampled too. A list's first block
    stands where the counts of the lists before it sum up to."""
    if period <= size:
        return blocks
    lists = blocks.groupBy("list_id").agg((F.max("block_no") + 1).alias("m"))
    heads = running(lists, ["list_id"], F.col("m"), "through").select("list_id", (F.col("through") - F.col("m")).alias("skip"))
    return blocks.join(heads, "list_id").where(F.pmod(F.col("skip") + F.col("block_no"), F.lit(period // size)) == 0).drop("skip")


def count_targets(blocks: DataFrame, width: int, period="exhaustive", by: list[str] | None = None, size: int = 256) -> DataFrame:
    """by, len, target, freq."""
    by = ["stream"] if by is None else by
    if period != "exhaustive" and (period < width or period & (period - 1)):
        raise ValueError("period must be a power of two, at least the width")
    if period != "exhaustive" and period > size:
        # One sample point at the head of each chosen block stands for `period` integers.
        rows = sparse_blocks(blocks, period, size)
        parts = [F.struct(F.lit(n).alias("len"), F.slice("vals", 1, n).alias("target"), F.lit(period // n).cast("bigint").alias("w")) for n in lengths(width)]
        rows = rows.select(*by, F.inline(F.array(*parts))).where(F.size("target") == F.col("len"))
    else:
        rows = _tiles(blocks, width, period, by)
    return rows.groupBy(*by, "len", "target").agg(F.sum("w").alias("freq"))


def bottom_k(blocks: DataFrame, width: int, capacity: int, seed: int = 1) -> DataFrame:
    """Bounded-space counting: a fixed-size sample of slices, those whose place has
    the smallest engine-neutral hash, counted with equal weights. stream, len,
    target, freq."""
    rows = blocks.select("stream", "list_id", "block_no", F.explode(F.array(*[F.lit(n) for n in lengths(width)])).alias("len"), "vals")
    rows = rows.select("stream", "list_id", "block_no", "len", "vals", F.explode(F.sequence(F.lit(0), F.floor((F.size("vals") - F.col("len")) / F.col("len")).cast("int"))).alias("at"))
    place = (F.pmod("list_id", F.lit(1_000_003)) * 1_000_003 + F.col("block_no") * 8_191 + F.col("at") * 127 + F.col("len") * 31 + seed) % 2_147_483_647
    key = (place * 48_271) % 2_147_483_647
    rows = rows.withColumn("key", key).orderBy("key", "stream", "list_id", "block_no", "len", "at").limit(capacity)
    rows = rows.select("stream", "len", F.slice("vals", F.col("at") * F.col("len") + 1, F.col("len")).alias("target"))
    return rows.groupBy("stream", "len", "target").agg(F.count("*").alias("freq"))


def approx_targets(blocks: DataFrame, width: int, k: int) -> DataFrame:
    """Bounded-space counting with Spark's mergeable heavy-hitter sketch, per stream and
    length. stream, len, target (text), freq."""
    rows = _tiles(blocks, width, "exhaustive", ["stream"]).select("stream", "len", F.concat_ws(",", F.col("target").cast("array<string>")).alias("t"))
    rows = rows.groupBy("stream", "len").agg(F.expr(f"approx_top_k(t, {k}, {max(8 * k, 1000)})").alias("top"))
    return rows.select("stream", "len", F.inline("top")).toDF("stream", "len", "target", "freq")
