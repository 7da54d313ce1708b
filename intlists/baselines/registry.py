"""All baseline codecs by name, and their use on block rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from intlists.baselines import bytewise, entropy, packed, sets, words
from intlists.baselines.common import Codec, headed, starts_of
from intlists.functions import columns as C
from intlists.sources.store import written

CODECS: dict[str, Codec] = {c.name: c for m in (bytewise, words, packed, sets) for c in m.CODECS}

#: Sizes in bytes as Column expressions over an array of values.
SIZE = {
    "raw32": lambda a: 4 * F.size(a),
    "varbyte": C.bytes_varbyte,
    "masked_varbyte": C.bytes_varbyte,
    "stream_varbyte": C.bytes_group,
    "group_varint": C.bytes_group,
    "varint_g8": C.bytes_g8,
    "packed": C.bytes_packed,
    "pfor": C.bytes_pfor,
    "optpfor": C.bytes_optpfor,
    "gamma": lambda a: F.ceil(C.bits_gamma(a) / 8),
    "delta": lambda a: F.ceil(C.bits_delta(a) / 8),
    "rice3": lambda a: F.ceil(C.bits_rice(a, 3) / 8),
}

_KEY = ("stream", "list_id", "block_no", "n", "base", "last")
_SIZES = pa.schema([("codec", pa.string()), ("stream", pa.string()), ("ints", pa.int64()), ("nbytes", pa.int64())])
PAYLOAD = "stream string, list_id bigint, block_no bigint, n int, base bigint, last bigint, codec string, nbytes bigint, payload binary"
_BLOCK = "stream string, list_id bigint, block_no bigint, n int, base bigint, last bigint, vals array<bigint>"


def raw_of(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a pyarrow binary array, offsets from 0."""
    offs = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None and offs[-1] > offs[0] else np.zeros(0, np.uint8)
    return data, offs - offs[0]


def binary(data: np.ndarray, offs: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.binary(), len(offs) - 1, [None, pa.py_buffer(offs.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data))])


def values_of(column) -> tuple[np.ndarray, np.ndarray]:
    """Flat values and offsets of a pyarrow list array, offsets from 0."""
    offs = np.asarray(column.offsets).astype(np.int64)
    return np.asarray(column.values)[offs[0] : offs[-1]], offs - offs[0]


def lists(flat: np.ndarray, offs: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(flat.astype(np.int64, copy=False)))


def encode_batch(codec: Codec, flat: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if codec.encode_many:
        return codec.encode_many(flat, offs)
    raw = [codec.encode(flat[a:b]) for a, b in zip(offs, offs[1:], strict=False)]
    return np.frombuffer(b"".join(raw), np.uint8), starts_of(np.array([len(r) for r in raw], np.int64))


def decode_batch(codec: Codec, data: np.ndarray, offs: np.ndarray, counts: np.ndarray) -> np.ndarray:
    if codec.decode_many:
        return codec.decode_many(data, offs, counts)
    raw = data.tobytes()
    return np.concatenate([np.zeros(0, np.int64), *(codec.decode(raw[a:b], n) for a, b, n in zip(offs[:-1].tolist(), offs[1:].tolist(), counts.tolist(), strict=True))])


def absolute(flat: np.ndarray, counts: np.ndarray, own: np.ndarray, base: np.ndarray) -> np.ndarray:
    """Running sums behind `base` in the blocks marked by `own`; other blocks as they are."""
    total = np.cumsum(flat)
    first = starts_of(counts)[:-1]
    before = np.where(first > 0, total[np.maximum(first - 1, 0)], 0) if len(flat) else first
    return np.where(np.repeat(own, counts), total + np.repeat(base - before, counts), flat)


def is_docids(streams) -> np.ndarray:
    import pyarrow.compute as pc

    return np.asarray(pc.equal(streams, "docids"))


def encode(blocks: DataFrame, name: str) -> DataFrame:
    codec = CODECS[name]

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            data, offs = encode_batch(codec, *values_of(batch.column(6)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array([name] * batch.num_rows), pa.array(np.diff(offs)), binary(data, offs)], names=[*_KEY, "codec", "nbytes", "payload"])

    return blocks.select(*_KEY, "vals").mapInArrow(run, PAYLOAD)


def sizes(blocks: DataFrame, names) -> DataFrame:
    """codec, stream, ints, nbytes: payload bytes of all blocks under each codec, every
    block encoded by all of them in one pass and its bytes only counted."""
    names = list(names)

    def run(batches):
        for batch in batches:
            flat, offs = values_of(batch.column(1))
            own = is_docids(batch.column(0))
            for name in names:
                n = np.diff(encode_batch(CODECS[name], flat, offs)[1])
                both = [("docids", own), ("freqs", ~own)]
                rows = [(name, stream, int(np.diff(offs)[at].sum()), int(n[at].sum())) for stream, at in both if at.any()]
                yield pa.RecordBatch.from_pylist([dict(zip(("codec", "stream", "ints", "nbytes"), r, strict=True)) for r in rows], _SIZES)

    rows = blocks.select("stream", "vals").mapInArrow(run, "codec string, stream string, ints bigint, nbytes bigint")
    return rows.groupBy("codec", "stream").agg(F.sum("ints").alias("ints"), F.sum("nbytes").alias("nbytes"))


def decode(encoded: DataFrame, name: str, documents: bool = False) -> DataFrame:
    """Block rows. With `documents`, those of docids hold documents instead of gaps."""
    codec = CODECS[name]

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            counts = np.asarray(batch.column(3)).astype(np.int64)
            vals = decode_batch(codec, *raw_of(batch.column(6)), counts)
            if documents:
                vals = absolute(vals, counts, is_docids(batch.column(0)), np.asarray(batch.column(4)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], lists(vals, starts_of(counts))], names=[*_KEY, "vals"])

    return encoded.select(*_KEY, "payload").mapInArrow(run, _BLOCK)


# --- codecs that need a model of the whole stream

def entropy_models(full: DataFrame) -> dict[tuple[str, int], np.ndarray]:
    """(stream, context) -> scaled frequencies: one aggregation to at most 64 * 256
    rows a stream."""
    v = F.col("vals")
    folded = F.transform(v, lambda x: F.when(x <= entropy.DIRECT - 1, x - 1).otherwise(
        entropy.DIRECT - 1 + F.when(x < entropy.DIRECT, 0).when(x < entropy.DIRECT + 256, 1).when(x < entropy.DIRECT + 65536, 2).when(x < entropy.DIRECT + (1 << 24), 3).otherwise(4)))
    mid = F.element_at(F.array_sort(v), F.floor((F.size(v) + 1) / 2).cast("int"))
    # The context in a projection of its own: beside explode it would be computed for every value.
    rows = full.select("stream", C.context_max_median(F.array_max(v), mid).alias("context"), "vals")
    rows = rows.select("stream", "context", F.explode(folded).alias("symbol"))
    rows = rows.groupBy("stream", "context", "symbol").agg(F.count("*").alias("n")).collect()
    counts: dict[tuple[str, int], np.ndarray] = {}
    for r in rows:
        counts.setdefault((r.stream, r.context), np.zeros(256, np.int64))[r.symbol] = r.n
    return {k: entropy.scaled(c) for k, c in counts.items()}


def model_bytes(models: dict) -> int:
    """What a decoder is sent of the models: two bytes a frequency."""
    return sum(2 * len(f) for f in models.values())


def entropy_encode(full: DataFrame, models: dict) -> DataFrame:
    """Payload: the context byte, then the coded block."""
    keys = sorted(models)
    shipped = full.sparkSession.sparkContext.broadcast((keys, [models[k] for k in keys]))

    def run(batches):
        keys, own = shipped.value
        number = {k: i for i, k in enumerate(keys)}
        freq, start, _ = entropy.tables(own)
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            v = values_of(batch.column(6))[0].reshape(n, -1)
            ctx = entropy.context_of(v)
            model = np.array([number[k] for k in zip(batch.column(0).to_pylist(), ctx.tolist(), strict=True)], np.int64)
            data, offs = headed(ctx.astype(np.uint8), *entropy.encode_many(v, model, freq, start))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array(["ans_ctx"] * n), pa.array(np.diff(offs)), binary(data, offs)], names=[*_KEY, "codec", "nbytes", "payload"])

    return full.select(*_KEY, "vals").mapInArrow(run, PAYLOAD)


def entropy_decode(encoded: DataFrame, models: dict, size: int, documents: bool = False) -> DataFrame:
    keys = sorted(models)
    shipped = encoded.sparkSession.sparkContext.broadcast((keys, [models[k] for k in keys]))

    def run(batches):
        keys, own = shipped.value
        number = {k: i for i, k in enumerate(keys)}
        made = entropy.tables(own)
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            data, offs = raw_of(batch.column(6))
            model = np.array([number[k] for k in zip(batch.column(0).to_pylist(), data[offs[:-1]].tolist(), strict=True)], np.int64)
            body = np.ones(len(data), bool)
            body[offs[:-1]] = False
            vals = entropy.decode_many(data[body], offs - np.arange(n + 1), size, model, *made).ravel()
            counts = np.full(n, size)
            if documents:
                vals = absolute(vals, counts, is_docids(batch.column(0)), np.asarray(batch.column(4)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], lists(vals, starts_of(counts))], names=[*_KEY, "vals"])

    return encoded.select(*_KEY, "payload").mapInArrow(run, _BLOCK)


#: Minima by which lists find their likes.
HASHES = 8


def clusters(postings: DataFrame, hashes: int = HASHES) -> DataFrame:
    """list_id, cluster. Each list has `hashes` minima of hashed documents; two lists share
    one as often as their documents agree. A list joins the cluster of that minimum of its
    own which most lists share (then of the lowest function and value)."""
    mins = postings.groupBy("list_id").agg(*[F.min(F.xxhash64("d", F.lit(i))).alias(f"h{i}") for i in range(hashes)])
    own = mins.select("list_id", F.inline(F.array(*[F.struct(F.lit(i).alias("i"), F.col(f"h{i}").alias("h")) for i in range(hashes)])))
    shared = own.groupBy("i", "h").agg(F.count("*").alias("lists"))
    best = own.join(shared, ["i", "h"]).groupBy("list_id").agg(F.max_by(F.struct("i", "h"), F.struct("lists", -F.col("i"), -F.col("h"))).alias("x"))
    return best.select("list_id", F.xxhash64("x.i", "x.h").alias("cluster"))


def references(postings: DataFrame, own: DataFrame) -> DataFrame:
    """cluster, d: documents that at least two lists of a cluster hold. own: list_id, cluster."""
    return postings.join(own, "list_id").groupBy("cluster", "d").agg(F.count("*").alias("c")).where("c > 1").select("cluster", "d")


def reference_sizes(postings: DataFrame, size: int, own: DataFrame) -> DataFrame:
    """cluster, nbytes: what a decoder needs beside the lists' payloads, each cluster's
    whole reference once, as partitioned Elias-Fano in blocks of `size` documents."""
    from intlists.operators import blocks as B

    rows = references(postings, own).select(F.col("cluster").alias("list_id"), "d", F.lit(1).cast("bigint").alias("f"))
    coded = encode(B.split_streams(B.cut_both(rows, size)).where("stream = 'docids'"), "pef")
    return coded.groupBy(F.col("list_id").alias("cluster")).agg(F.sum("nbytes").alias("nbytes"))


#: Ranges that documents are divided into to bring blocks and references together.
RANGES = 4096


def clustered(postings: DataFrame, size: int, own: DataFrame) -> DataFrame:
    """Clustered Elias-Fano of the documents of blocks of `size` postings: list_id,
    block_no, n, base, nbytes, payload, reference. own: list_id, cluster. A block's
    reference are the documents of its range that at least two lists of its cluster
    hold; blocks meet them by cluster and range of documents. nbytes are the payload's;
    references are charged once a cluster, by `reference_sizes`."""
    from intlists.operators import blocks as B

    both = B.cut_both(postings, size).select("list_id", "block_no", "n", "base", "last", "gaps")
    width = max(1, -(-(postings.agg(F.max("d")).first()[0] or 1) // RANGES))
    shared = references(postings, own).withColumn("part", F.floor(F.col("d") / width))
    rows = both.join(own, "list_id")
    ref = rows.select("list_id", "block_no", "cluster", "base", "last", F.explode(F.sequence(F.floor((F.col("base") + 1) / width), F.floor(F.col("last") / width))).alias("part"))
    ref = ref.join(shared, ["cluster", "part"]).where("d > base and d <= last")
    ref = ref.groupBy("list_id", "block_no").agg(F.array_sort(F.collect_list(F.col("d") - F.col("base"))).alias("reference"))
    rows = rows.join(ref, ["list_id", "block_no"], "left").select("list_id", "block_no", "n", "base", "gaps", F.coalesce("reference", F.array().cast("array<bigint>")).alias("reference"))

    def run(batches):
        for batch in batches:
            raw = [sets.clustered_encode(np.array(g, np.int64), np.array(r, np.int64)) for g, r in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(map(len, raw), pa.int64()), pa.array(raw, pa.binary()), batch.column(5)], names=["list_id", "block_no", "n", "base", "nbytes", "payload", "reference"])

    return rows.mapInArrow(run, "list_id bigint, block_no bigint, n int, base bigint, nbytes bigint, payload binary, reference array<bigint>")


def clustered_sizes(postings: DataFrame, size: int, own: DataFrame) -> DataFrame:
    """list_id, block_no, n, base, nbytes of `clustered`, without payloads. Their bytes
    depend on counts only: how many documents of a block its reference holds, and how
    many the reference has in the block's range. The latter is a difference of ranks in
    the cluster's reference, so no block meets the documents of its range."""
    from intlists.operators import postings as P

    rows = postings.select("list_id", "d").join(own, "list_id")
    held = rows.groupBy("cluster", "d").agg((F.count("*") > 1).cast("bigint").alias("inside")).withColumn("part", F.floor(F.col("d") / P.BUCKET))
    held = written(held)
    before = Window.partitionBy("cluster").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    heads = held.groupBy("cluster", "part").agg(F.sum("inside").alias("m")).select("cluster", "part", F.coalesce(F.sum("m").over(before), F.lit(0)).alias("skip"))
    within = Window.partitionBy("cluster", "part").orderBy("d").rowsBetween(Window.unboundedPreceding, 0)
    ranks = held.withColumn("rank", F.sum("inside").over(within)).join(heads, ["cluster", "part"]).select("cluster", "d", "inside", (F.col("skip") + F.col("rank")).alias("rank"))
    both = P.ranked(rows.join(ranks, ["cluster", "d"]).select("list_id", "d", "inside", "rank")).withColumn("block_no", F.floor((F.col("rn") - 1) / size))
    both = written(both.groupBy("list_id", "block_no").agg(
        F.count("*").alias("n"), F.min(F.col("d") - F.col("gap")).alias("base"), F.max("d").alias("last"), F.sum("inside").alias("k"), F.max("rank").alias("top"),
    ))
    back = both.select("list_id", (F.col("block_no") + 1).alias("block_no"), F.col("top").alias("skip"))
    got = both.join(back, ["list_id", "block_no"], "left").withColumn("reference", F.col("top") - F.coalesce("skip", F.lit(0))).withColumn("span", F.col("last") - F.col("base"))

    def coded(n: str, universe: str):
        low = F.greatest(F.lit(0), C.bit_length32(F.expr(f"({universe}) div greatest(1, {n})")) - 1).cast("int")
        bits = F.col(n) * low + F.col(n) + F.call_function("shiftright", F.expr(universe), low) + 1
        return F.when(F.col(n) > 0, F.ceil(bits / 8)).otherwise(0)

    got = got.withColumn("out", F.col("n") - F.col("k"))
    nbytes = F.ceil(C.bit_length32(F.col("k") + 1) / 7) + F.ceil(C.bit_length32("span") / 7) + coded("k", "reference") + coded("out", "span + 1")
    return got.select("list_id", "block_no", "n", "base", nbytes.cast("bigint").alias("nbytes"))


def clustered_decode(encoded: DataFrame) -> DataFrame:
    """list_id, d."""

    def run(batches):
        for batch in batches:
            vals = [sets.clustered_decode(p, n, np.array(r, np.int64)) for p, n, r in zip(batch.column(3).to_pylist(), batch.column(1).to_pylist(), batch.column(4).to_pylist(), strict=True)]
            n = [len(v) for v in vals]
            d = [np.cumsum(v) + b for v, b in zip(vals, batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.asarray(batch.column(0)), n)), pa.array(np.concatenate([np.zeros(0, np.int64), *d]))], names=["list_id", "d"])

    return encoded.select("list_id", "n", "base", "payload", "reference").mapInArrow(run, "list_id bigint, d bigint")
