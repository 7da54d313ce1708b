"""Codecs of sorted sets: interpolative, partitioned and clustered Elias-Fano.

Integers become their running sums first; the count is known, the last sum is
written in front as a byte varint and charged.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from intlists.baselines.common import (
    BitReader, Bits, Codec, bit_lengths, bits_many, fixed_bits, get_varbyte, joined, of_many, put_varbyte, ranks, starts_of, unpack_bits, varbyte_many,
)


@lru_cache(maxsize=1024)
def interp_order(n: int) -> np.ndarray:
    """Nodes (left neighbour + 1, middle, right neighbour) of n elements whose last is
    known: the middle of a stretch first, then its left and right halves."""
    out, todo = [], [(0, n - 1)]
    while todo:
        a, b = todo.pop()
        if b > a:
            m = a + (b - a) // 2
            out.append((a, m, b))
            todo += [(m + 1, b), (a, m)]
    return np.array(out, np.int64).reshape(-1, 3)


def _truncated(size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Shorter width and how many values have it, for numbers below `size`."""
    k = bit_lengths(size - 1)
    return np.maximum(k - 1, 0), (np.int64(1) << k) - size


def _by_count(counts: np.ndarray):
    for n in np.unique(counts[counts > 0]).tolist():
        yield n, np.flatnonzero(counts == n)


def interp_many(v: np.ndarray, offs: np.ndarray):
    """The last sum as byte varint; then the middle element in the range that its
    neighbours leave it, and both halves. All nodes of all blocks of one length at once."""
    counts = np.diff(offs)
    total = starts_of(v)
    last = total[offs[1:]] - total[offs[:-1]]
    head, head_at = varbyte_many(last[counts > 0], np.arange(int((counts > 0).sum()) + 1))
    nodes = np.maximum(counts - 1, 0)
    at = starts_of(nodes)
    values, widths = np.zeros(int(at[-1]), np.int64), np.zeros(int(at[-1]), np.int64)
    for n, own in _by_count(counts):
        if n == 1:
            continue
        a, m, b = interp_order(n).T
        s = np.zeros((len(own), n + 1), np.int64)
        s[:, 1:] = total[offs[own][:, None] + 1 + np.arange(n)] - total[offs[own]][:, None]
        low = s[:, a] + 1 + (m - a)
        size = s[:, b + 1] - (b - 1 - m) - low
        short, many = _truncated(size)
        x = s[:, m + 1] - low
        long = x >= many
        to = at[own][:, None] + np.arange(n - 1)
        values[to] = np.where(size > 1, x + np.where(long, many, 0), 0)
        widths[to] = np.where(size > 1, short + long, 0)
    bits, bits_at = bits_many(values, widths, at)
    heads = np.zeros(len(counts), np.int64)
    heads[counts > 0] = np.diff(head_at)
    out_at = starts_of(heads + np.diff(bits_at))
    out = np.zeros(int(out_at[-1]), np.uint8)
    out[np.repeat(out_at[:-1], heads) + ranks(heads)] = head
    body = np.diff(bits_at)
    out[np.repeat(out_at[:-1] + heads, body) + ranks(body)] = bits
    return out, out_at


def interp_values(data: np.ndarray, offs: np.ndarray, counts: np.ndarray):
    """Nodes in order, in step over all blocks of one length: a number's place depends on
    the widths of all before it."""
    out, first, bits = np.zeros(int(counts.sum()), np.int64), starts_of(counts), Bits(data)
    for n, own in _by_count(counts):
        s, at = np.zeros((n + 1, len(own)), np.int64), offs[own].copy()
        open_ = np.arange(len(own))
        for k in range(10):
            byte = data[at[open_]]
            s[n, open_] |= (byte & 127).astype(np.int64) << (7 * k)
            at[open_] += 1
            open_ = open_[byte < 128]
            if not len(open_):
                break
        at *= 8
        for a, m, b in interp_order(n).tolist():
            low = s[a] + (1 + m - a)
            size = s[b + 1] - (b - 1 - m) - low
            short, many = _truncated(size)
            x = bits.get(at, short)
            more = (x >= many) & (size > 1)
            x = np.where(more, (x << 1 | bits.get(at + short, more.astype(np.int64))) - many, x)
            at += np.where(size > 1, short + more, 0)
            s[m + 1] = low + np.where(size > 1, x, 0)
        out[first[own][:, None] + np.arange(n)] = np.diff(s, axis=0).T
    return out


def ef_bits(n: int, universe: int) -> int:
    """Bits of n numbers below `universe` with floor(log2(universe / n)) low bits."""
    low = max(0, (universe // n).bit_length() - 1)
    return n * low + n + (universe >> low) + 1


def _ef_put(x: np.ndarray, universe: int) -> tuple[list, list]:
    n = len(x)
    low = max(0, (universe // n).bit_length() - 1)
    steps = np.diff(np.concatenate([[0], x >> low]))
    values = [*(x & ((1 << low) - 1)).tolist(), *[1] * n, 0]
    widths = [*[low] * n, *(steps + 1).tolist(), (universe >> low) - int(x[-1] >> low) + 1]
    return values, widths


def _ef_get(r: BitReader, n: int, universe: int) -> np.ndarray:
    low = max(0, (universe // n).bit_length() - 1)
    lows = unpack_bits(np.packbits(r.bits[r.at : r.at + low * n]).tobytes(), low, n)
    r.at += low * n
    ones = np.flatnonzero(r.bits[r.at : r.at + n + (universe >> low) + 1])[:n]
    r.at += n + (universe >> low) + 1
    return ((ones - np.arange(n)) << low) | lows


def partitions(total: np.ndarray, offs: np.ndarray, optimal: bool, step: int = 16, uniform: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """Sizes of partitions of all blocks, and where each block's begin: all `uniform` long,
    or cheapest over ends at multiples of `step`. total: 0 and the running sums of the
    values. All blocks of one length at once; of equal partitions the earliest last one wins."""
    counts = np.diff(offs)
    if not optimal:
        parts = -(-counts // uniform)
        left = np.repeat(counts, parts) - uniform * ranks(parts)
        return np.minimum(left, uniform), starts_of(parts)
    parts = np.zeros(len(counts), np.int64)
    found = []
    for n, own in _by_count(counts):
        ends = np.array([0, *range(step, n, step), n])
        sums = total[offs[own][:, None] + ends]
        best, prev = np.zeros((len(own), len(ends)), np.int64), np.zeros((len(own), len(ends)), np.int64)
        rows = np.arange(len(own))
        for e in range(1, len(ends)):
            paid = best[:, :e] + _part_bits(ends[e] - ends[:e], sums[:, e : e + 1] - sums[:, :e])
            prev[:, e] = paid.argmin(1)
            best[:, e] = paid[rows, prev[:, e]]
        at = np.full(len(own), len(ends) - 1)
        while len(rows):
            came = prev[rows, at[rows]]
            found.append((own[rows], ends[came], ends[at[rows]] - ends[came]))
            parts[own[rows]] += 1
            at[rows] = came
            rows = rows[came > 0]
    if not found:
        return np.zeros(0, np.int64), starts_of(parts)
    block, begin, size = (np.concatenate(x) for x in zip(*found, strict=True))
    return size[np.lexsort((begin, block))], starts_of(parts)


def _part_bits(n: np.ndarray, width: np.ndarray) -> np.ndarray:
    """Bits of partitions of n numbers in a range, with their headers."""
    head = 16 + 7 * np.maximum(1, -(-bit_lengths(width) // 7)) + 7
    low = np.maximum(0, bit_lengths(width // n) - 1)
    return head + np.where(n == width, 0, np.minimum(n * low + n + (width >> low) + 1, width))


def _pef_many(optimal: bool):
    """Partitions: implicit (all numbers of the range), bitmap, or Elias-Fano,
    whichever is smallest; headers hold kind, count and range."""

    def many(v: np.ndarray, offs: np.ndarray):
        total = starts_of(v)
        n, first = partitions(total, offs, optimal)
        at = starts_of(n)
        width = np.diff(total[at])
        low = np.maximum(0, bit_lengths(width // n) - 1)
        kind = np.where(n == width, 0, np.where(width <= n * low + n + (width >> low) + 1, 1, 2))
        heads = varbyte_many(np.stack([n << 2 | kind, width], 1).ravel(), 2 * first)
        items = np.choose(kind, [0 * n, n, 2 * n + 1])
        to = starts_of(items)
        values, widths = np.ones(int(to[-1]), np.int64), np.zeros(int(to[-1]), np.int64)
        # A bitmap is a one at each number; the last is the range's last. Elias-Fano: low bits, steps of the high ones in unary, what is left.
        x = total[1:] - np.repeat(total[at[:-1]], n) - 1
        each, rank = np.repeat(np.arange(len(n)), n), ranks(n)
        shift = np.where(kind == 2, low, 0)[each]
        high = x >> shift
        step = np.where(rank > 0, np.diff(high, prepend=0), high) + 1
        mapped, split = kind[each] == 1, kind[each] == 2
        widths[(to[each] + rank)[mapped]] = np.where(rank > 0, step - 1, step)[mapped]
        place = (to[each] + rank)[split]
        values[place], widths[place] = (x & ((1 << shift) - 1))[split], shift[split]
        widths[place + n[each][split]] = step[split]
        last = kind == 2
        end = to[1:][last] - 1
        values[end], widths[end] = 0, ((width >> low) - (high[at[1:] - 1] if len(n) else low))[last] + 1
        return joined([heads, bits_many(values, widths, to[first])])

    return many


def _pef_encode(optimal: bool):
    many = _pef_many(optimal)
    return lambda v: many(np.asarray(v, np.int64), np.array([0, len(v)]))[0].tobytes()


def pef_decode(raw: bytes, n: int) -> np.ndarray:
    got, heads, at = 0, [], 0
    while got < n:
        h, used = get_varbyte(raw[at:], 2)
        at += used
        heads.append((int(h[0]) >> 2, int(h[0]) & 3, int(h[1])))
        got += heads[-1][0]
    r, base, out = BitReader(raw[at:]), 0, []
    for k, kind, width in heads:
        if kind == 0:
            x = np.arange(k)
        elif kind == 1:
            x = np.flatnonzero(r.bits[r.at : r.at + width])
            r.at += width
        else:
            x = _ef_get(r, k, width)
        out.append(x + base + 1)
        base += width
    return np.diff(np.concatenate([[0], *out]))


CODECS = [
    of_many("interp", interp_many, interp_values),
    Codec("pef", _pef_encode(True), pef_decode, _pef_many(True)),
    Codec("pef_uniform", _pef_encode(False), pef_decode, _pef_many(False)),
]


def clustered_encode(v: np.ndarray, reference: np.ndarray) -> bytes:
    """A list against its cluster's reference: the places in the reference of the
    documents that are in it, and the others, both as Elias-Fano."""
    s = np.cumsum(v)
    inside = np.isin(s, reference)
    out = [put_varbyte(np.array([int(inside.sum()) + 1, int(s[-1]) if len(s) else 1]))]
    for x, universe in ((np.searchsorted(reference, s[inside]), len(reference)), (s[~inside], int(s[-1]) + 1 if len(s) else 1)):
        if len(x):
            p, q = _ef_put(x, universe)
            out.append(fixed_bits(np.array(p, np.uint64), np.array(q, np.int64)))
    return b"".join(out)


def clustered_decode(raw: bytes, n: int, reference: np.ndarray) -> np.ndarray:
    head, at = get_varbyte(raw, 2)
    k, top = int(head[0]) - 1, int(head[1])
    found = []
    for count, universe, pick in ((k, len(reference), True), (n - k, top + 1, False)):
        if count:
            r = BitReader(raw[at:])
            x = _ef_get(r, count, universe)
            at += -(-r.at // 8)
            found.append(reference[x] if pick else x)
    s = np.sort(np.concatenate(found)) if found else np.zeros(0, np.int64)
    return np.diff(np.concatenate([[0], s]))
