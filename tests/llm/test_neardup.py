import random
import re

import numpy as np
import pytest

from intlists.llm import neardup

DOCS = "doc_id bigint, text string, n bigint"


def shingles(t):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows, percent):
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            c = len(sets[i] & sets[j])
            if c and 100 * c >= percent * len(sets[i] | sets[j]):
                up[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (d, _) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), d), d)
    return sorted((d, len(sets[i]), least[root(i)], d == least[root(i)]) for i, (d, _) in enumerate(rows))


def family(seed, n=150):
    rng = random.Random(seed)
    vocab = ["The", "of", "É", "naïve"] + ["".join(rng.choices("abcdef", k=6)) for _ in range(800)]
    bases = [rng.choices(vocab, k=rng.choice([6, 40, 150, 300])) for _ in range(6)]
    rows = []
    for i in range(n):
        w = list(rng.choice(bases)) if rng.random() < 0.8 else rng.choices(vocab, k=rng.randint(0, 60))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3, 5, 8])):
            if w:
                w[rng.randrange(len(w))] = rng.choice(vocab)
        t = " ".join(w)
        rows.append((i * 2 - 9, t.upper() if rng.random() < 0.1 and t.isascii() else t))
    return [*rows, (5001, ""), (5000, " \n"), (5002, "one two"), (4999, "One  two"), (5003, "three")]


@pytest.mark.parametrize("percent,crowd,block", [(85, 4096, 256), (80, 4096, 256), (85, 7, 3)])
def test_against_brute_force(spark, percent, crowd, block):
    rows = family(percent + crowd)
    df = spark.createDataFrame([(*r, 1) for r in rows], DOCS).repartition(4)
    got = sorted(tuple(r) for r in neardup.classes(df, percent, crowd=crowd, block=block).select("doc_id", "n_shingles", "component_id", "kept").collect())
    assert got == brute(rows, percent)


def test_edges(spark):
    assert neardup.classes(spark.createDataFrame([], DOCS)).count() == 0
    long = " ".join(f"w{i}" for i in range(40_000))
    df = spark.createDataFrame([(3, long, 1), (3, long, 1), (9, long + " x", 1), (1, None, 1), (None, long, 1)], DOCS)
    got = {(r.doc_id, r.n_shingles, r.component_id, r.kept) for r in neardup.classes(df.withColumnRenamed("n", "root")).collect()}
    assert got == {(3, 39_996, 3, True), (9, 39_997, 3, False), (1, 0, 1, True), (None, 39_996, None, True)}


def test_sketches_estimate_and_merge():
    rng = np.random.default_rng(1)
    h = rng.integers(0, 2**63, 3000).astype(np.uint64)
    a, b = h[:2000], h[500:2500]
    ra, rb, ru = (neardup.registers(np.array([0, len(x)]), x)[0] for x in (a, b, np.concatenate([a, b])))
    assert (neardup.merge(ra, rb) == ru).all()
    j = neardup.joint_similarity((ra > rb).sum(), (ra < rb).sum(), (ra == rb).sum(), 2000.0, 2000.0)
    assert abs(j - 1500 / 2500) < 0.2
    assert neardup.joint_similarity(0, 0, 112, 10.0, 10.0) == pytest.approx(1)


def test_components(spark):
    rng = random.Random(4)
    edges = [(i, i + 1) for i in range(300)] + [(1000, 1000 + rng.randint(1, 90)) for _ in range(200)] + [(5000, 5000)]
    got = {r.node: r.root for r in neardup.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    want = {i: 0 for i in range(301)} | {b: 1000 for a, b in edges if a == 1000} | {1000: 1000}
    assert got == want


def test_one_id_with_different_texts(spark):
    words = [f"w{i}" for i in range(60)]
    a, b = " ".join(words), " ".join(reversed(words))
    rows = [(1, a), (2, b), (2, a), (2, b), (3, a + " x"), (None, a), (4, None), (4, "")]
    got = sorted((r.doc_id or 0, r.n_shingles, r.component_id or 0, r.kept) for r in neardup.classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert got == [(0, 56, 0, True), (1, 56, 1, True), (2, 56, 1, False), (2, 56, 1, False), (2, 56, 1, False), (3, 57, 1, False), (4, 0, 4, True), (4, 0, 4, True)]
