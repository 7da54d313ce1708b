"""Sizes, rates, profiles, bounds and checks."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from intlists.operators import decode as D
from intlists.operators import index as I

#: Bytes that find a block: its offset and first document.
ACCESS = 8


def payload_sizes(index: I.Index) -> DataFrame:
    """stream, part (full, tail), blocks, ints, nbytes."""
    part = F.when(F.col("selector") < 0, "tail").otherwise("full").alias("part")
    rows = index.rows.groupBy("stream", part).agg(F.count("*").alias("blocks"), F.sum("n").alias("ints"), F.sum("nbytes").alias("nbytes"))
    return rows.select("stream", "part", "blocks", "ints", "nbytes")


def total_size(index: I.Index) -> DataFrame:
    """stream, part, nbytes with subtotals (nulls): payload, tails, block access, dictionary."""
    spark = index.rows.sparkSession
    sizes = payload_sizes(index)
    parts = F.inline(F.array(F.struct(F.col("part"), F.col("nbytes")), F.struct(F.lit("access").alias("part"), (F.col("blocks") * ACCESS).alias("nbytes"))))
    books = [(s, "dictionary", I.dictionary_bytes(own, index.params.layout)) for s, own in index.books.items()]
    rows = sizes.select("stream", parts).unionByName(spark.createDataFrame(books, "stream string, part string, nbytes bigint"))
    return rows.rollup("stream", "part").agg(F.sum("nbytes").alias("nbytes"))


def bits_per_int(index: I.Index) -> DataFrame:
    """stream, ints, payload_bits (with tails and selectors), total_bits (with all)."""
    ints = payload_sizes(index).groupBy("stream").agg(F.sum("ints").alias("ints"), F.sum("nbytes").alias("paid"))
    total = total_size(index).where("stream is not null and part is null").select("stream", F.col("nbytes").alias("total"))
    return ints.join(total, "stream").select("stream", "ints", F.round(8 * F.col("paid") / F.col("ints"), 6).alias("payload_bits"), F.round(8 * F.col("total") / F.col("ints"), 6).alias("total_bits"))


def ints_per_code(index: I.Index) -> DataFrame:
    """stream, m (integers a code), m_units (integers a code or patch unit)."""
    return index.full.groupBy("stream").agg(
        F.round(F.sum("n") / F.sum("codes"), 6).alias("m"), F.round(F.sum("n") / F.sum("units"), 6).alias("m_units")
    )


def predict_decode(cost_per_code: float, m: float) -> float:
    """Nanoseconds an integer from nanoseconds a code and integers a code."""
    return cost_per_code / m


def decode_seconds(frame: DataFrame) -> float:
    """Wall clock of a whole decode into nowhere."""
    began = time.perf_counter()
    frame.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def kernel_seconds(index: I.Index, kind: str = "packed", copy: str = "flat") -> dict[str, dict]:
    """Seconds and counters of the kernel alone over all blocks, by stream: seconds are
    those of one core, summed over the Arrow batches of all tasks. Counters stand in for
    hardware ones, which PySpark can't read: symbols copied and used, codes, patches."""
    names = ("ns", "ints", "codes", "patches", "copied", "used", "runs")
    lay = D.layouts(index.books, kind)
    made = {(st, s): (book, lay[st][s]) for st, own in index.books.items() for s, book in own.items()}
    shipped = index.full.sparkSession.sparkContext.broadcast(made)

    def run(batches):
        warm = set()
        for batch in batches:
            streams, sel = np.array(batch.column(0).to_pylist(), object), np.asarray(batch.column(1))
            units, raw, out = np.asarray(batch.column(2)), batch.column(3).to_pylist(), []
            for key in set(zip(streams.tolist(), sel.tolist(), strict=True)):
                at = np.flatnonzero((streams == key[0]) & (sel == key[1]))
                own, n = [raw[i] for i in at], units[at]
                if key not in warm:
                    D.kernel(own[:8], n[:8], *shipped.value[key], copy)
                    warm.add(key)
                began = time.perf_counter_ns()
                vals, c = D.kernel(own, n, *shipped.value[key], copy)
                took = time.perf_counter_ns() - began
                out.append((key[0], took, vals.size, *(c[x] for x in names[2:])))
            columns = list(zip(*out, strict=True)) or [[]] * (1 + len(names))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64() if i else pa.string()) for i, c in enumerate(columns)], names=["stream", *names])

    rows = index.full.select("stream", "selector", "units", "payload").mapInArrow(run, "stream string, " + ", ".join(f"{x} bigint" for x in names))
    out = {st: {"seconds": 0.0} | dict.fromkeys(names[1:], 0) for st in index.books}
    for r in rows.groupBy("stream").agg(*[F.sum(x).alias(x) for x in names]).collect():
        out[r.stream] = {"seconds": r.ns / 1e9} | {x: r[x] for x in names[1:]}
    return out


def length_profile(logical: DataFrame, codebook: DataFrame) -> DataFrame:
    """stream, kind, len, codes, ints, and their shares in percent, and dictionary
    entries. logical: decode.units_frame; codebook: rows with context = selector."""
    codes = logical.select("stream", "selector", F.explode("codes").alias("code"))
    book = codebook.select("stream", F.col("context").alias("selector"), "code", "kind", F.when(F.col("kind") == "escape", 1).otherwise(F.col("len")).alias("len"))
    used = codes.join(book, ["stream", "selector", "code"]).groupBy("stream", "kind", "len").agg(F.count("*").alias("codes"), F.sum("len").alias("ints"))
    entries = book.groupBy("stream", "kind", "len").agg(F.count("*").alias("entries"))
    rows = entries.join(used, ["stream", "kind", "len"], "left").na.fill(0, ["codes", "ints"])
    w = Window.partitionBy("stream")
    return rows.select("stream", "kind", "len", "entries", "codes", "ints", *[F.round(F.try_divide(100 * F.col(c), F.sum(c).over(w)), 4).alias(f"{c}_percent") for c in ("entries", "codes", "ints")])


def entropy_bits(logical: DataFrame) -> DataFrame:
    """stream, codes, bits: what one optimal zero-order coder a stream and selector would take."""
    counts = logical.select("stream", "selector", F.explode("codes").alias("code")).groupBy("stream", "selector", "code").agg(F.count("*").alias("n"))
    total = F.sum("n").over(Window.partitionBy("stream", "selector"))
    counts = counts.withColumn("bits", -F.col("n") * F.log2(F.col("n") / total))
    return counts.groupBy("stream").agg(F.sum("n").alias("codes"), F.round(F.sum("bits"), 3).alias("bits"))


def value_entropy(stream: DataFrame) -> DataFrame:
    """stream, n, bits an integer of the values' zero-order entropy. stream: stream, v."""
    counts = stream.groupBy("stream", "v").agg(F.count("*").alias("c"))
    total = F.sum("c").over(Window.partitionBy("stream"))
    counts = counts.withColumn("part", -F.col("c") * F.log2(F.col("c") / total))
    return counts.groupBy("stream").agg(F.sum("c").alias("n"), F.round(F.sum("part") / F.sum("c"), 6).alias("bits"))


def value_profile(stream: DataFrame) -> DataFrame:
    """stream, v, n."""
    return stream.groupBy("stream", "v").agg(F.count("*").alias("n"))


def collection(postings: DataFrame) -> DataFrame:
    return postings.agg(F.count_distinct("list_id").alias("lists"), F.count("*").alias("postings"), F.count_distinct("d").alias("documents"))


def verify(index: I.Index, postings: DataFrame) -> DataFrame:
    """Rows that differ between an index and its source: none."""
    a, b = I.restore(index).select("list_id", "d", "f", F.lit(1).alias("n")), postings.select("list_id", "d", "f", F.lit(-1).alias("n"))
    found = a.unionByName(b).groupBy("list_id", "d", "f").agg(F.sum("n").alias("n")).where("n <> 0")
    return found.select("list_id", "d", "f", F.when(F.col("n") > 0, "index").otherwise("source").alias("side"), F.explode(F.sequence(F.lit(1), F.abs("n"))).alias("copy")).drop("copy")


def parse_gain(greedy: DataFrame, optimal: DataFrame) -> DataFrame:
    """stream, greedy units, optimal units, saved. Inputs: encode.parse_units."""
    a = greedy.select("stream", "list_id", "block_no", F.col("units").alias("g"))
    both = a.join(optimal.select("stream", "list_id", "block_no", F.col("units").alias("o")), ["stream", "list_id", "block_no"])
    return both.groupBy("stream").agg(F.sum("g").alias("greedy_units"), F.sum("o").alias("optimal_units"), F.sum(F.col("g") - F.col("o")).alias("saved"))


def sampling_error(sampled: DataFrame, exact: DataFrame) -> DataFrame:
    """stream, targets, found, mean absolute relative error of counts. Sampled counts
    are scaled to the exact total of their length."""
    keys = ["stream", "len", "target"]
    w = Window.partitionBy("stream", "len")
    a = sampled.withColumn("share", F.col("freq") / F.sum("freq").over(w)).select(*keys, "share")
    b = exact.withColumn("total", F.sum("freq").over(w)).select(*keys, F.col("freq").alias("exact"), "total")
    both = b.join(a, keys, "left").withColumn("error", F.abs(F.coalesce(F.col("share") * F.col("total"), F.lit(0.0)) - F.col("exact")) / F.col("exact"))
    return both.groupBy("stream").agg(F.count("*").alias("targets"), F.count("share").alias("found"), F.round(F.avg("error"), 6).alias("mean_error"))


def frontier(points: DataFrame) -> DataFrame:
    """codec, size, seconds of the codecs that none beats on both."""
    w = Window.orderBy("size", "seconds", "codec").rowsBetween(Window.unboundedPreceding, -1)
    return points.withColumn("best", F.min("seconds").over(w)).where(F.col("best").isNull() | (F.col("seconds") < F.col("best"))).drop("best")
