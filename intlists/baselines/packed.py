"""Packed and patched blocks, and bit-aligned codes."""

from __future__ import annotations

import numpy as np

from intlists.baselines.common import Bits, Codec, bit_lengths, bits_many, headed, joined, of_many, ranks, starts_of, varbyte_many, varbyte_values


def packed_many(v: np.ndarray, offs: np.ndarray):
    """The width of the largest value in a byte, then all values at that width."""
    n = np.diff(offs)
    full = n > 0
    width = np.zeros(len(n), np.int64)
    if len(v):
        width[full] = np.maximum.reduceat(bit_lengths(v), offs[:-1][full])
    data, at = bits_many(v, np.repeat(width, n), offs)
    out, at = headed(width[full], data, np.append(at[:-1][full], at[-1]))
    return out, np.append(at, at[-1])[np.cumsum(np.append(0, full))]


def packed_values(data, offs, counts):
    width = np.zeros(len(counts), np.int64)
    width[counts > 0] = data[offs[:-1][counts > 0]]
    each = np.repeat(width, counts)
    return Bits(data).get(np.repeat(8 * (offs[:-1] + 1), counts) + ranks(counts) * each, each)


def patched_many(v: np.ndarray, offs: np.ndarray, w: np.ndarray):
    """Width, number of exceptions, packed low bits, and for each exception its place
    and high bits. Blocks hold at most 256 values; 256 exceptions are written as 0
    with a full width byte of 128 more. w: each block's width; blocks without values have no bytes."""
    n = np.diff(offs)
    each = np.repeat(w, n)
    high = v >> each
    at = np.flatnonzero(high)
    found = starts_of(high > 0)[offs]
    k = np.diff(found)
    head = np.stack([w | np.where(k == 256, 128, 0), k & 255], 1).astype(np.uint8)[n > 0].ravel()
    places = (ranks(n)[at].astype(np.uint8), found)
    return joined([(head, starts_of(2 * (n > 0))), bits_many(v & ((1 << each) - 1), each, offs), places, varbyte_many(high[at], found)])


def patched_values(data, offs, counts):
    full = np.flatnonzero(counts)
    w, k = np.zeros(len(counts), np.int64), np.zeros(len(counts), np.int64)
    head = data[offs[full]].astype(np.int64)
    w[full], k[full] = head & 127, data[offs[full] + 1] + np.where(head & 128, 256, 0)
    begin = offs[:-1] + 2
    end = begin + -(-counts * w // 8)
    each = np.repeat(w, counts)
    out = Bits(data).get(np.repeat(8 * begin, counts) + ranks(counts) * each, each)
    to = np.repeat(starts_of(counts)[:-1], k) + data[np.repeat(end, k) + ranks(k)]
    left = np.where(k > 0, offs[1:] - end - k, 0)
    high = varbyte_values(data[np.repeat(end + k, left) + ranks(left)])[0]
    out[to] |= high << each[to]
    return out


def pfor_many(v: np.ndarray, offs: np.ndarray, percent: int = 90):
    """The width of the smallest value that `percent` of a block don't exceed."""
    n = np.diff(offs)
    block = np.repeat(np.arange(len(n)), n)
    need = np.sort(block << 7 | bit_lengths(v)) & 127
    w = np.zeros(len(n), np.int64)
    w[n > 0] = need[(offs[:-1] + -(-n * percent // 100) - 1)[n > 0]]
    return patched_many(v, offs, w)


def optpfor_many(v: np.ndarray, offs: np.ndarray):
    """The width of fewest bytes, then the smallest."""
    n, need, width = np.diff(offs), np.arange(65), np.arange(33)
    block = np.repeat(np.arange(len(n)), n)
    held = np.bincount(block * 65 + bit_lengths(v), minlength=65 * len(n)).reshape(-1, 65)
    high = -(-np.maximum(need[:, None] - width, 0) // 7)
    size = -(-n[:, None] * width // 8) + held @ ((high > 0) + high)
    return patched_many(v, offs, size.argmin(1))


def gamma_many(v, offs):
    return bits_many(v, 2 * bit_lengths(v) - 1, offs)


def in_step(step):
    """A decoder of codes that follow each other: step(bits, places) gives the values at
    the places and the bits they took. All blocks advance together."""

    def decode(data, offs, counts):
        bits, first = Bits(data), starts_of(counts)
        out = np.zeros(int(first[-1]), np.int64)
        at, live = 8 * offs[:-1], np.flatnonzero(counts)
        for j in range(int(counts.max(initial=0))):
            live = live[counts[live] > j]
            out[first[live] + j], took = step(bits, at[live])
            at[live] += took
        return out

    return decode


def _gamma(bits: Bits, at: np.ndarray):
    k = bits.zeros(at)
    return (1 << k) | bits.get(at + k + 1, k), 2 * k + 1


def _delta(bits: Bits, at: np.ndarray):
    n, took = _gamma(bits, at)
    return (1 << (n - 1)) | bits.get(at + took, n - 1), took + n - 1


def delta_many(v, offs):
    n = bit_lengths(v)
    values = np.stack([n, v - (1 << (n - 1))], 1).ravel()
    return bits_many(values, np.stack([2 * bit_lengths(n) - 1, n - 1], 1).ravel(), 2 * offs)


def rice(k: int) -> Codec:
    def many(v, offs):
        v = v - 1
        values = np.stack([np.ones(len(v), np.int64), v & ((1 << k) - 1)], 1).ravel()
        return bits_many(values, np.stack([(v >> k) + 1, np.full(len(v), k)], 1).ravel(), 2 * offs)

    def step(bits, at):
        n = bits.zeros(at)
        return (n << k | bits.get(at + n + 1, np.full(len(at), k))) + 1, n + 1 + k

    return of_many(f"rice{k}", many, in_step(step))


CODECS = [
    of_many("packed", packed_many, packed_values),
    of_many("pfor", pfor_many, patched_values),
    of_many("optpfor", optpfor_many, patched_values),
    of_many("gamma", gamma_many, in_step(_gamma)),
    of_many("delta", delta_many, in_step(_delta)),
    rice(3),
]
