import random
import re
from collections import Counter

import numpy as np
import pytest

from intlists.llm import recompression, suffix_array

DOCS = "doc_id bigint, text string, lang string"


def brute_bytes(texts, size):
    raws = [t.encode() if t else b"" for t in texts]
    n = Counter(r[i : i + size] for r in raws for i in range(len(r) - size + 1))
    out = []
    for r in raws:
        gone = bytearray(len(r))
        for i in range(len(r) - size + 1):
            if n[r[i : i + size]] > 1:
                gone[i : i + size] = b"\x01" * size
        kept = bytes(b for b, g in zip(r, gone) if not g)
        out.append((len(r), sum(gone), len(re.findall(b"\x01+", bytes(gone))), kept))
    return out


def brute_words(rows, size):
    words = {d: re.findall(r"[^\x20\x09-\x0D]+", t or "") for d, t in rows}
    least = {}
    for d, w in words.items():
        for i in range(len(w) - size + 1):
            k = tuple(w[i : i + size])
            least[k] = min(least.get(k, d), d)
    out = {}
    for d, w in words.items():
        gone = [False] * len(w)
        for i in range(len(w) - size + 1):
            if least[tuple(w[i : i + size])] < d:
                gone[i : i + size] = [True] * size
        out[d] = (len(w), sum(gone), " ".join(x for x, g in zip(w, gone) if not g))
    return out


def corpus(seed, n=60):
    rng = random.Random(seed)
    vocab = ["the", "of", "a", "été", "naïve", "x"] + ["".join(rng.choices("abcdeé", k=rng.randint(1, 9))) for _ in range(400)]
    passages = [" ".join(rng.choices(vocab, k=rng.choice([49, 50, 51, 70, 120]))) for _ in range(4)]
    passages += ["aaaa " * 90, "ab ab " * 60, "zyx" * 200, "q" * 900]
    texts = []
    for i in range(n):
        parts = [" ".join(rng.choices(vocab, k=rng.randint(0, 160)))]
        for _ in range(rng.randint(0, 2)):
            parts += [rng.choice(passages), " ".join(rng.choices(vocab, k=rng.randint(0, 60)))]
        t = "\n".join(parts)
        if texts and rng.random() < 0.3:  # near copies
            w = rng.choice(texts).split(" ")
            for _ in range(rng.randint(0, 3)):
                w[rng.randrange(len(w))] = rng.choice(vocab)
            t = " ".join(w)
        texts.append(t)
    return [*texts, "", "short", texts[0]]


@pytest.mark.parametrize("size", [20, 60, 400])
def test_two_stage_order_sorts(size):
    rng = np.random.default_rng(size)
    raw = b"\xff".join([bytes(rng.choice([97, 98, 99], 900).astype(np.uint8)), b"a" * 700, b"ab" * 300, bytes(rng.choice([97, 98], 800).astype(np.uint8))]) + b"\xff"
    text = np.zeros(len(raw) + 8, np.uint8)
    text[: len(raw)] = np.frombuffer(raw, np.uint8) + np.uint8(1)
    order = suffix_array.two_stage_order(text, text[: len(raw)] > 0, size)
    assert sorted(order.tolist()) == np.flatnonzero(text[: len(raw)] > 0).tolist()
    full = text[: len(raw)].tobytes()
    # Stretches end in a 0, so only what stands before it must be in order.
    keys = [full[i : i + size].split(b"\0")[0] for i in order.tolist()]
    whole = [k for i, k in zip(order.tolist(), keys) if len(k) == size]
    assert whole == sorted(whole)


@pytest.mark.parametrize("hot", [4096, 2])
@pytest.mark.parametrize("size", [400, 37])
def test_bytes_against_brute_force(spark, hot, size):
    texts = corpus(size + hot)
    df = spark.createDataFrame([(i, t, "en") for i, t in enumerate(texts)] + [(len(texts), None, None)], DOCS).repartition(5)
    got = {r.doc_id: r for r in suffix_array.remove(df, size=size, hot=hot).collect()}
    want = brute_bytes([*texts, None], size)
    assert len(got) == len(want)
    for i, w in enumerate(want):
        assert (got[i].n_bytes, got[i].n_removed, got[i].n_spans, bytes(got[i].kept)) == w, i
    assert sum(w[1] for w in want) > 0


@pytest.mark.parametrize("hot", [4096, 2])
@pytest.mark.parametrize("size", [50, 8])
def test_words_against_brute_force(spark, hot, size):
    texts = corpus(size + hot + 1)
    rows = [(i * 3 - 7, t) for i, t in enumerate(texts)] + [(10_000, None)]
    df = spark.createDataFrame([(*r, "x") for r in rows], DOCS).repartition(5)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in recompression.remove(df, size=size, hot=hot).collect()}
    want = brute_words(rows, size)
    assert got == want
    assert sum(w[1] for w in want.values()) > 0


@pytest.mark.parametrize("hot", [4096, 2])
def test_one_id_with_different_texts(spark, hot):
    texts = corpus(11)[:30]
    rows = [(i // 3, t, "en") for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS).repartition(3)
    got = sorted((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in suffix_array.remove(df, size=60, hot=hot).collect())
    assert got == sorted((d, *w) for (d, _, _), w in zip(rows, brute_bytes(texts, 60)))
    least = {}
    for d, t, _ in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        for i in range(len(w) - 7):
            least[tuple(w[i : i + 8])] = min(least.get(tuple(w[i : i + 8]), d), d)
    want = []
    for d, t, _ in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        gone = {j for i in range(len(w) - 7) if least[tuple(w[i : i + 8])] < d for j in range(i, i + 8)}
        want.append((d, len(w), len(gone), " ".join(x for j, x in enumerate(w) if j not in gone)))
    assert sorted((r.doc_id, r.n_words, r.n_removed, r.kept) for r in recompression.remove(df, size=8, hot=hot).collect()) == sorted(want)


def test_edges(spark):
    empty = spark.createDataFrame([], DOCS)
    assert suffix_array.remove(empty).count() == 0 and recompression.remove(empty).count() == 0
    long = "word " * 30_000
    rows = [(1, long, "a"), (1, long, "a"), (2, None, "b"), (None, long, "c")]
    df = spark.createDataFrame(rows, DOCS).withColumnRenamed("lang", "key")
    a = sorted((r.doc_id or 0, r.n_bytes, r.n_removed) for r in suffix_array.remove(df).collect())
    assert a == [(0, 150_000, 0), (1, 150_000, 150_000), (1, 150_000, 150_000), (2, 0, 0)]
    b = sorted((r.doc_id or 0, r.n_words, r.n_removed) for r in recompression.remove(df).collect())
    assert b == [(0, 30_000, 0), (1, 30_000, 0), (1, 30_000, 0), (2, 0, 0)]
    assert {c for r in recompression.remove(df, columns=("key",)).collect() for c in r.asDict()} == {"doc_id", "n_words", "n_removed", "kept", "own_key"}
