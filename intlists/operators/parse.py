"""Parsing blocks into codes: greedy and optimal, for many blocks at once.

Blocks form a matrix (one row each). Fingerprints of all windows of a length come
from those of shorter ones; one search finds the code of each, and
the target is compared value by value before it counts. Every code then is an
edge from a place to a later one: greedy parsing takes the longest from each
place it reaches, optimal parsing is a shortest path swept left to right over
all blocks together.
"""

from __future__ import annotations

import numpy as np

from intlists.operators.codebook import Book

_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _B
    return x ^ (x >> np.uint64(29))


def _windows(h: dict[int, np.ndarray], m: int) -> np.ndarray:
    """Fingerprints of windows of m values from those of single ones, h[1]: of the
    largest power of two below m and of the rest."""
    if m not in h:
        k = 1 << (m - 1).bit_length() - 1
        head, rest = _windows(h, k), _windows(h, m - k)
        h[m] = _mix(head[:, : head.shape[1] - (m - k)] * _A + rest[:, k:])
    return h[m]


def _table(book: Book) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """length -> sorted fingerprints, their codes and targets."""
    if not book._match:
        for m in sorted({len(t) for t in book.targets}):
            rows = [(i, t) for i, t in enumerate(book.targets) if len(t) == m]
            codes = np.array([i for i, _ in rows]) + book.first_target
            targets = np.array([t for _, t in rows], np.int64)
            h = _windows({1: _mix(targets.astype(np.uint64) + np.uint64(1))}, m)[:, 0]
            order = np.argsort(h, kind="stable")
            book._match[m] = h[order], codes[order], targets[order]
    return book._match


def match_planes(vals: np.ndarray, book: Book) -> dict[int, np.ndarray]:
    """length -> code of the target at each place of each block, or -1."""
    table = _table(book)
    planes, h = {}, {1: _mix(vals.astype(np.uint64) + np.uint64(1))}
    for m, (keys, codes, targets) in table.items():
        if m > min(book.width, vals.shape[1]):
            continue
        own = _windows(h, m)
        at = np.searchsorted(keys, own)
        at[at == len(keys)] = 0
        hit = keys[at] == own
        r, c = np.nonzero(hit)
        if len(r):
            same = np.ones(len(r), bool)
            for k in range(m):
                same &= vals[r, c + k] == targets[at[r, c], k]
            hit[r[~same], c[~same]] = False
        planes[m] = np.where(hit, codes[at], -1)
    return planes


def ones_ahead(vals: np.ndarray) -> np.ndarray:
    """How many ones follow from each place on."""
    n = vals.shape[1]
    places = np.arange(n)
    stop = np.where(vals != 1, places, n)
    return np.minimum.accumulate(stop[:, ::-1], 1)[:, ::-1] - places


def escape_units(vals: np.ndarray, b: int) -> np.ndarray:
    """Patch units that value - 1 takes."""
    out = np.ones(vals.shape, np.int64)
    v = (vals - 1) >> b
    while v.any():
        out += v > 0
        v = v >> b
    return out


def _edges(vals: np.ndarray, book: Book):
    """(length, mask, code, cost) of every kind of edge, costs in units; escapes apart."""
    planes, ahead, size = match_planes(vals, book), ones_ahead(vals), vals.shape[1]
    for m, codes in sorted(planes.items()):
        yield m, codes >= 0, codes
    for i in reversed(range(len(book.runs))):
        n = book.runs[i]
        if n <= size:
            yield n, ahead >= n, np.full(vals.shape, book.escapes + i)


def greedy_places(vals: np.ndarray, book: Book) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where codes begin (a mask), the code at each place, and units of each block; the
    longest match from the left."""
    rows, size = vals.shape
    patch = escape_units(vals, book.b)
    if book.escapes:
        advance, code, cost = np.ones((rows, size), np.int64), patch - 1, 1 + patch
    else:
        advance, code, cost = np.zeros((rows, size), np.int64), np.full((rows, size), -1), patch * 0
    for m, mask, codes in _edges(vals, book):
        k = mask.shape[1]
        advance[:, :k][mask] = m
        code[:, :k][mask] = codes[mask]
        cost[:, :k][mask] = 1
    used = np.zeros((rows, size), bool)
    at, live = np.zeros(rows, np.int64), np.arange(rows)
    while len(live):
        used[live, at[live]] = True
        step = advance[live, at[live]]
        if not step.all():
            raise ValueError("a value has no code: the book is not closed and has no escapes")
        at[live] += step
        live = live[at[live] < size]
    return used, code, (cost * used).sum(1)


def optimal_places(vals: np.ndarray, book: Book) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The same for a cheapest parse, and prefix costs (blocks x size + 1). Of equal
    parses into a place, the longest last code wins."""
    rows, size = vals.shape
    far = 1 << 40
    cost = np.full((size + 1, rows), far, np.int64)
    length, via = np.zeros((size + 1, rows), np.int64), np.zeros((size + 1, rows), np.int64)
    cost[0] = 0
    patch = escape_units(vals, book.b).T
    edges = [(m, mask.T, codes.T) for m, mask, codes in _edges(vals, book)]
    edges.sort(key=lambda e: -e[0])
    for i in range(size):
        here = cost[i]
        for m, mask, codes in edges:
            if i + m > size:
                continue
            better = mask[i] & (here + 1 < cost[i + m])
            cost[i + m][better] = here[better] + 1
            length[i + m][better] = m
            via[i + m][better] = codes[i][better]
        if book.escapes:
            better = here + 1 + patch[i] < cost[i + 1]
            cost[i + 1][better] = (here + 1 + patch[i])[better]
            length[i + 1][better] = 1
            via[i + 1][better] = (patch[i] - 1)[better]
    if (cost[size] >= far).any():
        raise ValueError("a value has no code: the book is not closed and has no escapes")
    used, code = np.zeros((rows, size), bool), np.zeros((rows, size), np.int64)
    at, live = np.full(rows, size), np.arange(rows)
    while len(live):
        came = at[live]
        at[live] -= length[came, live]
        used[live, at[live]] = True
        code[live, at[live]] = via[came, live]
        live = live[at[live] > 0]
    return used, code, cost[size], cost.T


def _by_row(used: np.ndarray, code: np.ndarray) -> list[np.ndarray]:
    return np.split(code[used], np.cumsum(used.sum(1))[:-1]) if len(used) else []


def greedy(vals: np.ndarray, book: Book) -> tuple[list[np.ndarray], np.ndarray]:
    """Codes of each block and total units."""
    used, code, units = greedy_places(vals, book)
    return _by_row(used, code), units


def optimal(vals: np.ndarray, book: Book) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Codes, units and prefix costs."""
    used, code, units, prefix = optimal_places(vals, book)
    return _by_row(used, code), units, prefix


def places(vals: np.ndarray, book: Book, method: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if method == "greedy":
        return greedy_places(vals, book)
    if method == "optimal":
        return optimal_places(vals, book)[:3]
    raise ValueError(method)


def parse(vals: np.ndarray, book: Book, method: str) -> tuple[list[np.ndarray], np.ndarray]:
    used, code, units = places(vals, book, method)
    return _by_row(used, code), units


def plural_parse(text: tuple[int, ...], strings: list[tuple[int, ...]]) -> list[int]:
    """Greedy parse over a plain list of strings, without exceptions (worked examples)."""
    index = {t: i for i, t in enumerate(strings)}
    top, at, out = max(map(len, strings)), 0, []
    while at < len(text):
        m = next(m for m in range(min(top, len(text) - at), 0, -1) if text[at : at + m] in index)
        out.append(index[text[at : at + m]])
        at += m
    return out
