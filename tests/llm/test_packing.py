import random
import zlib

import numpy as np
from intlists import _tokenizer_assets
import pytest

from intlists.llm import packing

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
DOCS = "doc_id bigint, text string, length string"


def direct(text):
    return packing._tokenizer(PATH).encode(text, add_special_tokens=False).ids + [2]


def test_encoder_equals_the_tokenizer():
    rng = random.Random(1)
    parts = ["a", "é", " ", "\n", "\t", ".", "1", "'s", " ll", "\u00a0", "\u3000", "  ", "ñ", "!!", "<|endoftext|>", "\r\n", "日本", "😀"]
    e = packing.encoder(PATH, _tokenizer_assets.PATTERN)
    for _ in range(3000):
        t = "".join(rng.choices(parts, k=rng.randint(0, 30)))
        assert e(t).tolist() + [2] == direct(t), repr(t)
    vocab = packing._tokenizer(PATH).get_vocab()
    for t in rng.sample(sorted(vocab), 5000):  # every token, as text, again
        try:
            t = bytes(map(packing._bytes_of().__getitem__, t)).decode()
        except (KeyError, UnicodeDecodeError):
            continue
        assert e(t).tolist() + [2] == direct(t), repr(t)
    long = "".join(rng.choices(parts, k=50_000))
    assert e(long).tolist() + [2] == direct(long)


def test_cut():
    assert packing.cut(1) == [(0, 1)] and packing.cut(1024) == [(0, 1024)]
    assert packing.cut(1025) == [(0, 1), (1, 1024)] and packing.cut(3 * 1024) == [(0, 1024), (1024, 1024), (2048, 1024)]


@pytest.mark.parametrize("seed", range(4))
def test_best_fit_decreasing_and_bound(seed):
    rng = np.random.default_rng(seed)
    sizes = np.unique(rng.integers(1, 100, 40))
    counts = rng.integers(1, 50, len(sizes))
    groups = packing.best_fit_decreasing(sizes, counts, 100)
    used = dict.fromkeys(sizes.tolist(), 0)
    for n, pattern in groups:
        assert sum(s * k for s, k, _ in pattern) <= 100
        at = 0
        for s, k, o in pattern:
            assert o == at
            at += s * k
            used[s] += n * k
    assert used == dict(zip(sizes.tolist(), counts.tolist()))
    # The same as placing one piece after the other.
    gaps = []
    for s in sorted(np.repeat(sizes, counts).tolist(), reverse=True):
        fit = min((g for g in gaps if g >= s), default=None)
        if fit is None:
            gaps.append(100 - s)
        else:
            gaps[gaps.index(fit)] -= s
    assert sum(n for n, _ in groups) == len(gaps) >= packing.lower_bound(sizes, counts, 100)


def test_bound_sees_more_than_volume():
    assert packing.lower_bound([60], [10], 100) == 10
    assert packing.lower_bound([34], [9], 100) == 5


@pytest.mark.parametrize("per", [20_000, 40])
def test_every_piece_has_its_place(spark, per, monkeypatch):
    monkeypatch.setattr(packing, "PER_PARTITION", per)
    rng = random.Random(per)
    words = ["alpha", "beta", "gamma", "d", "ε", "longer-word", "x1"]
    texts = [" ".join(rng.choices(words, k=rng.choice([0, 1, 5, 40, 200, 900, 2500]))) for _ in range(400)] + [None, "", "same", "same"]
    rows = [(i, t, "c") for i, t in enumerate(texts)] + [(7, texts[7], "c")]
    got = packing.pack(packing.pieces(spark.createDataFrame(rows, DOCS).repartition(3), PATH, _tokenizer_assets.PATTERN)).toPandas()
    for i, t in enumerate(texts):
        ids = direct(t or "")
        own = got[got.doc_id == i].drop_duplicates("piece").sort_values("piece")
        want = packing.cut(len(ids))
        assert list(zip(own.start, own.length)) == want
        assert own.ids_crc32.tolist() == [zlib.crc32(np.array(ids[a : a + n], "<u4").tobytes()) for a, n in want]
    assert len(got) == sum(len(packing.cut(len(direct(t or "")))) for _, t, _ in rows)
    for _, s in got.sort_values("offset").groupby("sequence_id"):
        assert s.offset.tolist() == [0, *np.cumsum(s.length)[:-1]] and s.length.sum() <= 1024
    at_once = sum(n for n, _ in packing.best_fit_decreasing(*np.unique(got.length, return_counts=True)))
    assert packing.lower_bound(*np.unique(got.length, return_counts=True)) <= got.sequence_id.nunique() <= at_once + (0 if per > 1000 else 6)


def test_empty_table(spark):
    assert packing.pack(packing.pieces(spark.createDataFrame([], DOCS), PATH, _tokenizer_assets.PATTERN)).count() == 0
