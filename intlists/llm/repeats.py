"""The frame that substring operators share: long repeats without shuffling windows.

A window is `size` consecutive units (bytes or words) of one text. Every window
chooses an anchor inside itself from its content alone, so equal windows choose
equal anchors at equal offsets. Runs of consecutive windows with one anchor form
a block; a block's `core` is a stretch around the anchor that all its windows
hold, its `context` the stretch they span together. So:

1. One row a block: hash of the core (key), hash of the context, document, place.
2. Per key: rows, smallest and largest context hash, smallest and largest
   document. A key of one row repeats nothing; a key of one context repeats
   entirely. Aggregated before the shuffle, so a hot key is one row a task.
3. Only keys with several contexts need their content: one representative of
   each (key, context) fetches it, and the operator's own method finds the
   windows that repeat within the key (`resolve`). Groups of more than `HOT`
   distinct contexts are dealt out by window hashes instead, which are combined
   before the shuffle: no task ever gathers a hot group.
4. What was found for a context holds for all blocks that have it.

Texts are cut into blocks once; the table of blocks is written, and deleted as soon
as the repeating ones are. Blocks are joined back on keys whose other side is one
row a key, which adaptive execution splits when hot. Keys of more than `HOT`
contexts are at most one in `HOT` of the representatives; up to CROWDS of them are
broadcast, so that no task gathers the rows of such a key.

A row is known by its doc_id; where any doc_id names different texts, by a hash of
the text too.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.llm.common import drop, materialise, quoted, text_chunks

#: Distinct contexts of a key beyond which its windows are dealt out one by one.
HOT = 8192
#: Keys above HOT that may be broadcast (8 bytes each); more are joined by a shuffle.
CROWDS = 1 << 20


@dataclass(frozen=True)
class Kind:
    """blocks(data, offs) -> key, ctx, text index, first window, windows;
    contents(text bytes, [(first, windows)]) -> the bytes of each context;
    windows(text bytes, [(first, windows)]) -> two uint64 hashes for each window, in order;
    resolve(list of groups) -> for each context, [(a, b, least document)]: windows a to b - 1 repeat.
        A group is a list of (content, windows, least document, most documents, weight)."""

    blocks: object
    contents: object
    windows: object
    resolve: object
    #: Repeats count only if they occur in a document with a smaller id.
    by_document: bool


def slices(batches, rows: int = 64):
    """Arrow batches in pieces of few rows: lists of blocks and their contents become
    Python objects many times their size."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)


def _rows(docs: DataFrame, kind: Kind) -> DataFrame:
    """One row a block, known by all columns of docs but the last, the text."""
    names = docs.columns[:-1]

    def run(batches):
        for batch in batches:
            known = [np.asarray(c) for c in batch.columns[:-1]]
            for row, data, offs in text_chunks(batch.column(len(known))):
                key, ctx, doc, first, n = kind.blocks(data, offs)
                # Equal blocks in a row (text of a short period) are one row that stands for `times` blocks.
                fresh = np.ones(len(key), bool)
                for v in (key, ctx, doc, n):
                    fresh[1:] &= v[1:] == v[:-1]
                fresh[1:] = ~(fresh[1:] & (first[1:] == first[:-1] + n[:-1]))
                at = np.flatnonzero(fresh)
                times = np.diff(np.append(at, len(key)))
                key, ctx, doc, place = key[at], ctx[at], doc[at], (first[at].astype(np.int64) << 16) | n[at]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(key.view(np.int64)), pa.array(ctx.view(np.int64)), *(pa.array(x[row + doc]) for x in known), pa.array(place), pa.array(times.astype(np.int32))],
                    names=["key", "ctx", *names, "at", "times"],
                )

    return docs.mapInArrow(run, "key bigint, ctx bigint, " + "".join(f"{c} bigint, " for c in names) + "at bigint, times int")


def _per_document(rows: DataFrame, docs: DataFrame, run, schema: str) -> DataFrame:
    """rows: what a document is known by and columns of one block; run gets batches of doc_id, text and a list of them."""
    names = docs.columns[:-1]
    listed = rows.groupBy(*names).agg(F.collect_list(F.struct(*[c for c in rows.columns if c not in names])).alias("blocks"))
    return docs.join(listed, names).select("doc_id", "text", "blocks").mapInArrow(run, schema)


def _groups(kind: Kind, weigh: int = 1 << 19):
    """Streams rows sorted by key into bundles of whole groups and resolves them."""

    def resolve(bundle):
        flat = [(key, ctx) for key, group in bundle for ctx, *_ in group]
        found = kind.resolve([[x[1:] for x in group] for _, group in bundle])
        out = [(*name, a, b, least) for name, spans in zip(flat, found, strict=True) for a, b, least in spans]
        cols = list(zip(*out, strict=True)) or [[]] * 5
        return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=["key", "ctx", "a", "b", "least"])

    def run(batches):
        bundle, group, last, size = [], [], None, 0
        for batch in batches:
            cols = [batch.column(i).to_pylist() for i in range(7)]
            for key, ctx, content, n, least, most, weight in zip(*cols, strict=True):
                if key != last:
                    if group:
                        bundle.append((last, group))
                    if size >= weigh:
                        yield resolve(bundle)
                        bundle, size = [], 0
                    group, last = [], key
                group.append((ctx, content, n, least, most, weight))
                size += len(content)
        if group:
            bundle.append((last, group))
        if bundle:
            yield resolve(bundle)

    return run


def repeated_windows(docs: DataFrame, kind: Kind, hot: int = HOT) -> DataFrame:
    """What a document is known by and `ranges`, an array of (a, b): windows a to b - 1
    repeat. docs: doc_id (not null), further columns by which a row is known, text."""
    known = docs.columns[:-1]
    rows = materialise(_rows(docs, kind))
    keys = rows.groupBy("key").agg(
        F.min("ctx").alias("c0"), F.max("ctx").alias("c1"),
        *([F.min("doc_id").alias("d0"), F.max("doc_id").alias("d1")] if kind.by_document else [F.sum("times").alias("n")]),
    )
    keys = keys.where((F.col("d0") < F.col("d1")) if kind.by_document else (F.col("n") > 1))
    least = F.col("d0") if kind.by_document else F.lit(None).cast("bigint")
    keys = keys.select("key", (F.col("c0") == F.col("c1")).alias("even"), least.alias("least"))
    found = materialise(rows.join(keys, "key"))
    drop(rows)

    even = found.where("even")
    first, count = F.shiftright("at", 16), F.col("at").bitwiseAND(65535)
    even = (even.where(F.col("doc_id") > F.col("least")) if kind.by_document else even).select(
        *known, first.alias("a"), (first + count * F.col("times")).alias("b")
    )
    odd = found.where(~F.col("even"))
    reps = odd.groupBy("key", "ctx").agg(
        F.min(F.struct(*known, "at")).alias("x"), F.max("doc_id").alias("most"), F.sum("times").alias("weight")
    ).select("key", "ctx", *(F.col(f"x.{c}").alias(c) for c in known), F.col("x.at").alias("at"), "most", "weight")
    reps = materialise(reps)
    crowds = materialise(reps.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > hot).select("key"))
    n_crowds = crowds.count()
    if n_crowds <= CROWDS:
        crowds = F.broadcast(crowds)
    cool = reps.join(crowds, "key", "left_anti") if n_crowds else reps

    def contents(batches):
        for batch in slices(batches):
            out = []
            for doc, text, blocks in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                places = [(x["at"] >> 16, x["at"] & 65535) for x in blocks]
                got = kind.contents(text.encode(), places)
                out += [(x["key"], x["ctx"], c, p[1], doc, x["most"], x["weight"]) for x, p, c in zip(blocks, places, got, strict=True)]
            cols = list(zip(*out, strict=True)) or [[]] * 7
            kinds = [pa.int64(), pa.int64(), pa.binary(), *[pa.int64()] * 4]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, kinds, strict=True)], names=["key", "ctx", "content", "n", "least", "most", "weight"])

    def windows(batches):
        for batch in slices(batches):
            for doc, text, blocks in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                places = [(x["at"] >> 16, x["at"] & 65535) for x in blocks]
                h1, h2 = kind.windows(text.encode(), places)
                n = np.array([p[1] for p in places])
                wide = lambda name: pa.array(np.repeat(np.array([x[name] for x in blocks], np.int64), n))  # noqa: B023, E731
                rel = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), wide("key"), wide("ctx"), pa.array(rel), pa.array(np.full(len(rel), doc)), wide("most"), wide("weight")],
                    names=["h1", "h2", "key", "ctx", "a", "doc_id", "most", "weight"],
                )

    sent = _per_document(cool, docs, contents, "key bigint, ctx bigint, content binary, n bigint, least bigint, most bigint, weight bigint")
    solved = sent.repartition("key").sortWithinPartitions("key", "ctx").mapInArrow(_groups(kind), "key bigint, ctx bigint, a bigint, b bigint, least bigint")
    if n_crowds:
        single = _per_document(reps.join(crowds, "key", "left_semi"), docs, windows, "h1 bigint, h2 bigint, key bigint, ctx bigint, a bigint, doc_id bigint, most bigint, weight bigint")
        single = materialise(single)
        same = single.groupBy("h1", "h2").agg(F.min("doc_id").alias("least"), F.max("most").alias("most"), F.sum("weight").alias("weight"))
        same = same.where(F.col("least") < F.col("most") if kind.by_document else F.col("weight") > 1).select("h1", "h2", "least")
        single = single.drop("doc_id", "most", "weight").join(same, ["h1", "h2"])
        solved = solved.unionByName(single.select("key", "ctx", "a", (F.col("a") + 1).alias("b"), "least"))

    back = odd.select("key", "ctx", *known, first.alias("first"), count.alias("n"), "times").join(solved, ["key", "ctx"])
    if kind.by_document:
        back = back.where(F.col("doc_id") > solved["least"])
    whole = F.array(F.struct(F.col("first").alias("a"), (F.col("first") + F.col("n") * F.col("times")).alias("b")))
    each = F.transform(
        F.sequence(F.lit(0), F.col("times") - 1),
        lambda k: F.struct((F.col("first") + k * F.col("n") + F.col("a")).alias("a"), (F.col("first") + k * F.col("n") + F.col("b")).alias("b")),
    )
    back = back.select(*known, F.inline(F.when((F.col("a") == 0) & (F.col("b") == F.col("n")), whole).otherwise(each)))
    return even.unionByName(back).groupBy(*known).agg(F.collect_list(F.struct("a", "b")).alias("ranges"))


def with_ranges(rows: DataFrame, kind: Kind, hot: int = HOT) -> DataFrame:
    """rows (doc_id, text, ...) and their `ranges`. Both joins of the texts deal them
    out alike, so Spark shuffles them once."""
    named, known = rows.where(F.col("doc_id").isNotNull()), ["doc_id"]
    mark = F.xxhash64("text")
    clash = named.groupBy("doc_id").agg(F.min(mark).alias("low"), F.max(mark).alias("high")).where("low < high").select("doc_id")
    if not clash.isEmpty():
        known = ["doc_id", "tag"]
        named = named.join(clash.withColumn("clash", F.lit(True)), "doc_id", "left")
        named = named.withColumn("tag", F.when(F.col("clash"), mark).otherwise(0)).drop("clash")
    found = named.join(repeated_windows(named.select(*known, "text"), kind, hot), known, "left").select(*map(quoted, rows.columns), "ranges")
    return found.unionByName(rows.where(F.col("doc_id").isNull()).withColumn("ranges", F.lit(None).cast("array<struct<a:bigint,b:bigint>>")))


def merged(ranges, size: int, limit: int) -> list[tuple[int, int]]:
    """Units covered by the windows of `ranges`, as disjoint sorted [start, end)."""
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        end = min(b - 1 + size, limit)
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], end)
        elif a < end:
            out.append([a, end])
    return [(a, b) for a, b in out]
