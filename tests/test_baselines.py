import random

import numpy as np
import pytest

from intlists.baselines import entropy, registry, sets
from intlists.operators import blocks as B


def samples():
    rng = random.Random(1)
    edge = [2**7 - 1, 2**7, 2**8 - 1, 2**8, 2**14, 2**16, 2**21, 2**24, 2**28 - 1, 2**28, 2**31, 2**32 - 1]
    out = [[], [1], [2**32 - 1], [1] * 256, [7] * 33, edge, list(range(1, 256))]
    for n in (31, 32, 33, 255, 256, 257):
        out.append([min(int(rng.expovariate(0.3)) + 1, 99) for _ in range(min(n, 256))])
        out.append([rng.choice([1, 1, 1, 1, 3, 200, 70_000]) for _ in range(min(n, 256))])
    return [np.array(v, np.int64) for v in out]


@pytest.mark.parametrize("name", sorted(registry.CODECS))
def test_round_trip(name):
    codec = registry.CODECS[name]
    for v in samples():
        if name in ("unary", "rice3") and len(v) and v.max() > 1 << 20:
            continue
        assert codec.decode(codec.encode(v), len(v)).tolist() == v.tolist()


def test_expected_orders():
    for v in samples():
        if len(v):
            size = {n: len(registry.CODECS[n].encode(v)) for n in ("packed", "pfor", "optpfor", "pef", "pef_uniform", "word32", "word32_mixed", "varbyte", "stream_varbyte", "group_varint")}
            assert size["optpfor"] <= size["pfor"] and size["word32_mixed"] <= size["word32"] + 4 and size["stream_varbyte"] == size["group_varint"]


def test_sizes_in_columns(spark):
    rows = [(i, v.tolist()) for i, v in enumerate(samples()) if len(v) and v.max() < 2**31]
    df = spark.createDataFrame(rows, "i bigint, vals array<bigint>")
    got = df.select("i", *[f("vals").cast("long").alias(n) for n, f in registry.SIZE.items()]).collect()
    for r in got:
        v = np.array(dict(rows)[r.i])
        for n in registry.SIZE:
            if n != "rice3" or v.max() < 1 << 20:
                assert r[n] == len(registry.CODECS[n].encode(v)), (n, r.i)


def test_entropy_rows():
    rng = np.random.default_rng(2)
    v = np.concatenate([rng.geometric(0.3, (20, 64)), rng.integers(1, 2**32 - 1, (5, 64))])
    sym, _ = entropy.fold(v)
    freq = entropy.scaled(np.bincount(sym.ravel(), minlength=256))
    raw = entropy.encode_rows(v, freq)
    assert (entropy.decode_rows(raw, 64, freq) == v).all()
    p = np.bincount(sym[:20].ravel(), minlength=256) / sym[:20].size
    bound = -(p[p > 0] * np.log2(p[p > 0])).sum() * 64 / 8
    assert np.mean([len(r) for r in raw[:20]]) < 1.3 * bound + 12


def test_clustered():
    rng = np.random.default_rng(3)
    ref = np.sort(rng.choice(1000, 300, False)) + 1
    s = np.unique(np.concatenate([ref[::3], rng.choice(1500, 40, False) + 1]))
    v = np.diff(np.concatenate([[0], s]))
    assert sets.clustered_decode(sets.clustered_encode(v, ref), len(v), ref).tolist() == v.tolist()


def test_references_are_charged(spark):
    from pyspark.sql import functions as F

    from intlists.plans import tables
    from intlists.plans import registry as plans

    sf = "/root/testdata/sf0.001"
    sizes = {(r.part, r.list_id): r.nbytes for r in plans.queries()["size_clustered_ef"](spark, sf).collect()}
    rows = tables.quantities(spark, sf)
    own = registry.clusters(rows)
    assert 1 < own.select("cluster").distinct().count() < own.count()
    held = {r.cluster: r.n for r in registry.references(rows, own).groupBy("cluster").agg(F.count("*").alias("n")).collect()}
    assert held and {k for part, k in sizes if part == "reference"} == held.keys()
    assert all(sizes["reference", k] > 0 for k in held)
    assert len([k for part, k in sizes if part == "list"]) == own.count()


@pytest.mark.parametrize("name", ("pfor", "optpfor", "pef", "pef_uniform"))
def test_whole_batches_equal_single_blocks(name):
    codec, blocks = registry.CODECS[name], samples()
    assert codec.encode_many
    offs = np.cumsum([0, *map(len, blocks)])
    data, at = registry.encode_batch(codec, np.concatenate(blocks), offs)
    assert [data[a:b].tobytes() for a, b in zip(at, at[1:], strict=False)] == [codec.encode(v) for v in blocks]
    assert registry.decode_batch(codec, data, at, np.diff(offs)).tolist() == np.concatenate(blocks).tolist()


def test_sizes_without_payloads_equal_payloads(spark):
    rng = np.random.default_rng(4)
    docs = [(k, int(d)) for k in range(12) for d in np.unique(rng.choice(1 + 40 * (k % 4 + 1), 1 + 20 * k % 90)) + 1 + 1000 * (k % 3)]
    postings = spark.createDataFrame([(k, d, 1 + d % 5) for k, d in docs], "list_id bigint, d bigint, f bigint")
    own = spark.createDataFrame([(k, k // 5) for k in range(12)], "list_id bigint, cluster bigint")
    key = ("list_id", "block_no", "n", "base", "nbytes")
    want = registry.clustered(postings, 16, own).select(*key).collect()
    assert len(want) > 12 and sorted(registry.clustered_sizes(postings, 16, own).select(*key).collect()) == sorted(want)
    rows = B.split_streams(B.cut_both(postings, 16))
    got = {(r.codec, r.stream): (r.ints, r.nbytes) for r in registry.sizes(rows, ("pef", "varbyte")).collect()}
    for name in ("pef", "varbyte"):
        for r in registry.encode(rows, name).groupBy("stream").agg({"n": "sum", "nbytes": "sum"}).collect():
            assert got.pop((name, r.stream)) == (r["sum(n)"], r["sum(nbytes)"])
    assert not got
