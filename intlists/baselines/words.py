"""Word-aligned codecs: selector and payload in one word, and 128-bit frames."""

from __future__ import annotations

import numpy as np

from intlists.baselines.common import Bits, Codec, _words, bit_lengths, of_many, ranks, starts_of

#: Fixed values: (values, bits of each) of the nine equal-width layouts of 28 payload bits.
LAYOUTS_28 = ((28, 1), (14, 2), (9, 3), (7, 4), (5, 5), (4, 7), (3, 9), (2, 14), (1, 28))
#: The same for 60 payload bits of 64-bit words.
LAYOUTS_60 = ((60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
#: Unequal widths that join the nine layouts: the first value is the wide one, or the last.
MIXED = tuple([(w,) + (s,) * ((28 - w) // s) for w, s in ((16, 3), (12, 4), (14, 7))] + [(s,) * ((28 - w) // s) + (w,) for w, s in ((16, 3), (12, 4), (14, 7))])
ESCAPE = 15


#: Blocks that are laid side by side.
SIDE = 1024


def _side_by_side(need: np.ndarray, offs: np.ndarray, pad: int):
    """Runs of blocks as matrices of the values' bits, zeros behind: (first block, matrix, counts)."""
    counts = np.diff(offs)
    for a in range(0, len(counts), SIDE):
        own = counts[a : a + SIDE]
        grid = np.zeros((len(own), int(own.max(initial=0)) + pad), np.int64)
        grid[np.repeat(np.arange(len(own)), own), ranks(own)] = need[offs[a] : offs[a + len(own)]]
        yield a, grid, own


def _picked(need: np.ndarray, offs: np.ndarray, layouts: list[tuple[int, ...]]):
    """Block, first value, layout (-1 if none fits) and values of each word: the layout that
    takes most of the values ahead. Missing values at the end of a block take no room."""
    order = sorted(range(len(layouts)), key=lambda i: -len(layouts[i]))
    size = np.array([len(x) for x in layouts])
    found = []
    for first, grid, counts in _side_by_side(need, offs, max(size)):
        n = grid.shape[1] - max(size)
        best = np.full((len(counts), n), -1)
        for i in order:
            fits = best < 0
            for j, w in enumerate(layouts[i]):
                fits &= grid[:, j : j + n] <= w
            best[fits] = i
        at, live = np.zeros(len(counts), np.int64), np.flatnonzero(counts)
        while len(live):
            pick = best[live, at[live]]
            took = np.minimum(np.where(pick < 0, 1, size[pick]), counts[live] - at[live])
            found.append(np.stack([live + first, at[live], pick, took]))
            at[live] += took
            live = live[at[live] < counts[live]]
    block, at, pick, took = np.concatenate(found, 1) if found else np.zeros((4, 0), np.int64)
    sort = np.lexsort((at, block))
    return block[sort], at[sort], pick[sort], took[sort]


def _word_codec(name: str, layouts: list[tuple[int, ...]], word: int) -> Codec:
    payload, kind = word - 4, f"<u{word // 8}"
    ahead = [payload - np.cumsum(x) for x in layouts]  # where each value's low bit stands

    def many(v: np.ndarray, offs: np.ndarray):
        block, at, pick, took = _picked(bit_lengths(v), offs, layouts)
        size = np.where(pick < 0, 2, 1)  # too wide: an escape word, and the value in the next
        place, at = starts_of(size), at + offs[block]
        out = np.zeros(int(place[-1]), np.uint64)
        wide = pick < 0
        out[place[:-1][wide]] = ESCAPE << payload
        out[place[:-1][wide] + 1] = v[at[wide]].astype(np.uint64)
        for i, shifts in enumerate(ahead):
            own = np.flatnonzero(pick == i)
            x = np.full(len(own), i << payload, np.uint64)
            for j, k in enumerate(shifts.tolist()):
                there = took[own] > j
                x[there] |= v[at[own[there]] + j].astype(np.uint64) << np.uint64(k)
            out[place[own]] = x
        return out.astype(kind).view(np.uint8), word // 8 * place[np.searchsorted(block, np.arange(len(offs)))]

    def values(data: np.ndarray, offs: np.ndarray, counts: np.ndarray):
        x = np.ascontiguousarray(data).view(kind).astype(np.uint64)
        offs = offs // (word // 8)
        # An escape word's successor is a value: of escapes that follow each other, every other is one.
        maybe = (x >> np.uint64(payload)) == ESCAPE
        fresh = np.ones(len(x), bool)
        fresh[1:] = ~maybe[:-1]
        fresh[offs[offs < len(x)]] = True
        run = np.flatnonzero(fresh)
        rank = np.arange(len(x)) - np.repeat(run, np.diff(np.append(run, len(x))))
        is_code = rank % 2 == 0
        code = np.flatnonzero(is_code)
        pick = (x[code] >> np.uint64(payload)).astype(np.int64)
        size = np.array([len(y) for y in layouts] + [1] * (ESCAPE + 1 - len(layouts)))[pick]
        block = np.searchsorted(offs, code, "right") - 1
        before = starts_of(size)
        before = before[:-1] - before[np.searchsorted(block, np.arange(len(counts)))][block]
        took = np.minimum(size, counts[block] - before)
        to = starts_of(counts)[block] + before
        out = np.zeros(int(counts.sum()), np.int64)
        wide = pick == ESCAPE
        out[to[wide]] = x[code[wide] + 1].astype(np.int64)
        for i, shifts in enumerate(ahead):
            own = np.flatnonzero(pick == i)
            for j, (k, w) in enumerate(zip(shifts.tolist(), layouts[i], strict=True)):
                there = own[took[own] > j]
                out[to[there] + j] = ((x[code[there]] >> np.uint64(k)) & np.uint64((1 << w) - 1)).astype(np.int64)
        return out

    return of_many(name, many, values)


EQUAL_28 = [(w,) * k for k, w in LAYOUTS_28]
EQUAL_60 = [(w,) * k for k, w in LAYOUTS_60]

#: Widths of values in a 128-bit frame.
FRAME_WIDTHS = (1, 2, 3, 4, 5, 6, 8, 10, 12, 16, 21, 32)


_PER_FRAME = np.array([128 // w for w in FRAME_WIDTHS])


def frames_many(v: np.ndarray, offs: np.ndarray):
    """128-bit frames of equal-width values; selectors stand in front, runs of equal
    ones as (selector, count - 1) in two half bytes, with the number of runs first."""
    need = bit_lengths(v)
    block, at, pick, took = _picked(need, offs, [(w,) * k for w, k in zip(FRAME_WIDTHS, _PER_FRAME.tolist(), strict=True)])
    blocks = len(offs) - 1
    first = np.ones(len(pick), bool)
    first[1:] = (pick[1:] != pick[:-1]) | (block[1:] != block[:-1])
    where = np.flatnonzero(first)
    rank = np.arange(len(pick)) - np.repeat(where, np.diff(np.append(where, len(pick))))
    head = np.flatnonzero(rank % 16 == 0)
    length = np.diff(np.append(head, len(pick)))
    runs = np.bincount(block[head], minlength=blocks)
    frames = np.bincount(block, minlength=blocks)
    place = starts_of(4 + runs + 16 * frames)
    width = np.array(FRAME_WIDTHS)[pick]
    begin = place[block] + 4 + runs[block] + 16 * (np.arange(len(pick)) - starts_of(frames)[block])
    ends = np.repeat(8 * begin, took) + (ranks(took) + 1) * np.repeat(width, took)
    out = _words(v[np.repeat(at + offs[block], took) + ranks(took)], ends, np.repeat(width, took), int(8 * place[-1])).copy()
    for k in range(4):
        out[place[:-1] + k] = runs >> (8 * k) & 255
    out[place[block[head]] + 4 + np.arange(len(head)) - starts_of(runs)[block[head]]] = pick[head] << 4 | (length - 1)
    return out, place


def frames_values(data: np.ndarray, offs: np.ndarray, counts: np.ndarray):
    runs = sum(data[offs[:-1] + k].astype(np.int64) << (8 * k) for k in range(4))
    heads = data[np.repeat(offs[:-1] + 4, runs) + ranks(runs)].astype(np.int64)
    of_run = np.repeat(np.arange(len(counts)), runs)
    n = (heads & 15) + 1
    pick, block = np.repeat(heads >> 4, n), np.repeat(of_run, n)
    frames = np.bincount(block, minlength=len(counts))
    begin = offs[block] + 4 + runs[block] + 16 * (np.arange(len(pick)) - starts_of(frames)[block])
    before = starts_of(_PER_FRAME[pick])
    before = before[:-1] - before[starts_of(frames)[:-1]][block]
    took = np.minimum(_PER_FRAME[pick], counts[block] - before)
    width = np.repeat(np.array(FRAME_WIDTHS)[pick], took)
    return Bits(data).get(np.repeat(8 * begin, took) + ranks(took) * width, width)


CODECS = [
    _word_codec("word32", EQUAL_28, 32),
    _word_codec("word32_mixed", EQUAL_28 + list(MIXED), 32),
    _word_codec("word64", EQUAL_60, 64),
    of_many("simdsel", frames_many, frames_values),
]
