"""The worked examples and exact counts of the methods."""

import random

import numpy as np
import pytest

from intlists.operators import context, decode, encode, layout, parse, select
from intlists.operators.codebook import Book, capacity, n_escapes, reserved, run_lengths

LETTERS = {"a": 1, "b": 2, "c": 3, "d": 4}


def s(text):
    return tuple(LETTERS[c] for c in text)


PLAIN = [s(x) for x in ("a", "b", "c", "d", "aa", "aaa", "ab", "aaaa")]
TARGETS = [s(x) for x in ("a", "b", "aa", "ab", "ba", "aaaa", "aaab")]


def small_book(size):
    return Book(3, 4, size, TARGETS, escapes=1, runs=[])


def test_plural_dictionary():
    assert parse.plural_parse(s("aaabaabcaaaab"), PLAIN) == [5, 1, 4, 1, 2, 7, 1]


def test_target_dictionary_with_escape():
    text = s("aaabaabcaaaab")
    codes, units = parse.greedy(np.array([text]), small_book(len(text)))
    assert codes[0].tolist() == [7, 3, 2, 0, 6, 2] and len(codes[0]) * 3 + 2 == 20
    assert units[0] == 7  # six codes and one patch unit


def test_optimal_beats_greedy():
    text = np.array([s("aadbaaaa")])
    assert parse.greedy(text, small_book(8))[1][0] == 6
    _, units, costs = parse.optimal(text, small_book(8))
    assert units[0] == 5 and costs[0].tolist() == [0, 1, 1, 3, 4, 4, 5, 5, 5]


def test_packed_and_overlapped_layouts():
    book = small_book(8)
    p = layout.packed(book)
    assert len(p.symbols) - 3 == 12 and [p.target(i) for i in range(7)] == TARGETS
    assert layout.superstring([s("aaaa"), s("aaab")]) == list(s("aaaab"))
    o = layout.overlapped(book)
    assert tuple(o.symbols[:-3].tolist()) == s("baaaab") and [o.target(i) for i in range(7)] == TARGETS


def test_reserved_codes():
    assert (n_escapes(16), run_lengths(256, 16), reserved(16, 16), capacity(16, 16)) == (2, [256, 128, 64, 32], 6, 65_530)
    assert Book(16, 16, 256, []).lengths().tolist() == [1, 2, 256, 128, 64, 32]
    assert [reserved(*x) for x in ((16, 8), (16, 4), (8, 16), (12, 16))] == [7, 8, 8, 7]
    assert n_escapes(16, 64) == 4


def test_rectangular_size():
    assert layout.rectangular(Book(16, 16, 256, [])).nbytes == 4.25 * 2**20


def test_context_limits():
    assert context.loglog([1, 2, 3, 4, 5, 16, 17, 256, 257, 65536, 65537, 2**32 - 1]).tolist() == [0, 0, 1, 1, 2, 2, 3, 3, 4, 4, 5, 5]


@pytest.mark.parametrize("c,m,want", [(2.495, 4.25, 0.59), (4.177, 4.63, 0.90), (5.342, 4.69, 1.14), (2.495, 5.02, 0.50), (4.177, 7.05, 0.59), (5.342, 7.87, 0.68)])
def test_decode_model(c, m, want):
    assert round(c / m, 2) == want


def test_memoryless_dictionary_takes_the_likeliest():
    got = select.memoryless({1: 0.7, 2: 0.2, 3: 0.05, 4: 0.05}, 8, 4)
    assert got[:3] == [(1,), (1, 1), (1, 1, 1)] and len(got) == 8


def lists(seed, size, n=40):
    rng = random.Random(seed)
    out = []
    for i in range(n):
        kind = i % 5
        if kind == 0:
            v = [1] * size
        elif kind == 1:
            v = [min(int(rng.expovariate(0.3)) + 1, 50) for _ in range(size)]
        elif kind == 2:
            v = ([1, 2, 3, 4] * size)[:size]
        elif kind == 3:
            v = [rng.choice([1, 1, 1, 1, 1, 2**8 - 1, 2**8, 2**8 + 1, 2**12, 2**12 + 1, 2**16, 2**16 + 1, 2**31, 2**32 - 1]) for _ in range(size)]
        else:
            v = [1] * size
            v[rng.randrange(size)] = 1000
        out.append(v)
    return np.array(out, np.int64)


@pytest.mark.parametrize("b,width,size", [(8, 16, 256), (8, 4, 32), (12, 16, 64), (16, 8, 64), (16, 16, 256)])
@pytest.mark.parametrize("method", ["greedy", "optimal"])
@pytest.mark.parametrize("kind", ["rectangular", "packed", "overlapped"])
def test_round_trip(b, width, size, method, kind):
    vals = lists(b + width, size)
    seen = {}
    for m in (1, 2, 4, 8, 16):
        if m <= width:
            for row in vals[::2]:
                for i in range(0, size, m):
                    t = tuple(row[i : i + m].tolist())
                    seen[t] = seen.get(t, 0) + 1
    targets = sorted(seen, key=lambda t: (-seen[t], -len(t), t))[: min(200, capacity(b, width, size))]
    book = Book(b, width, size, targets)
    codes, units = parse.parse(vals, book, method)
    streams = [encode.units_of(v, c, book) for v, c in zip(vals, codes)]
    assert [len(u) for u in streams] == units.tolist()
    raw = [encode.pack(u, b) for u in streams]
    lay = {"rectangular": layout.rectangular, "packed": layout.packed, "overlapped": layout.overlapped}[kind](book)
    for copy in ("constant", "variable", "flat"):
        got, _ = decode.kernel(raw, units, book, lay, copy)
        assert (got == vals).all()


def test_optimal_is_optimal_and_never_worse():
    rng = random.Random(3)
    for _ in range(30):
        vals = np.array([[rng.choice([1, 1, 2, 2, 3, 9]) for _ in range(9)]])
        strings = {tuple(rng.choices([1, 2, 3], k=k)) for k in (1, 2, 2, 4, 4)}
        book = Book(8, 4, 9, sorted(strings), runs=[])
        cost = [0] + [10**9] * 9
        for i in range(9):
            cost[i + 1] = min(cost[i + 1], cost[i] + 2)
            for m in (1, 2, 4):
                if i + m <= 9 and tuple(vals[0, i : i + m].tolist()) in strings:
                    cost[i + m] = min(cost[i + m], cost[i] + 1)
        units = parse.optimal(vals, book)[1][0]
        assert units == cost[9] <= parse.greedy(vals, book)[1][0]
