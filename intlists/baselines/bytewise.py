"""Byte-aligned codecs: raw words, byte varint and its variants."""

from __future__ import annotations

import zlib

import numpy as np

from intlists.baselines.common import Codec, bit_lengths, of_many, ranks, starts_of, varbyte_many, varbyte_values


def _sizes(v: np.ndarray) -> np.ndarray:
    return np.maximum(-(-bit_lengths(v) // 8), 1)


def _scatter(out: np.ndarray, place: np.ndarray, v: np.ndarray, n: np.ndarray) -> None:
    """Writes the n low bytes of each value, low ones first, from its place on."""
    for k in range(int(n.max(initial=0))):
        own = n > k
        out[place[own] + k] = (v[own] >> (8 * k)) & 255


def _gather(b: np.ndarray, start: np.ndarray, n: np.ndarray) -> np.ndarray:
    out = np.zeros(len(n), np.int64)
    for k in range(int(n.max(initial=0))):
        own = n > k
        out[own] |= b[start[own] + k].astype(np.int64) << (8 * k)
    return out


def _inside(n: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """What stands in front of each value within its block, in bytes."""
    at = starts_of(n)
    return at[:-1] - np.repeat(at[starts_of(counts)[:-1]], counts)


def raw_many(v, offs):
    return v.astype("<u4").view(np.uint8), 4 * offs


def raw_values(data, offs, counts):
    return np.ascontiguousarray(data).view("<u4").astype(np.int64)


def varbyte_back(data, offs, counts):
    return varbyte_values(data)[0]


def stream_many(v: np.ndarray, offs: np.ndarray):
    """Two control bits a value, all in front; then the data bytes."""
    n, counts = _sizes(v), np.diff(offs)
    heads = -(-counts // 4)
    at = starts_of(heads + np.diff(starts_of(n)[offs]))
    out = np.zeros(int(at[-1]), np.uint8)
    rank = ranks(counts)
    np.bitwise_or.at(out, np.repeat(at[:-1], counts) + rank // 4, ((n - 1) << (2 * (rank % 4))).astype(np.uint8))
    _scatter(out, np.repeat(at[:-1] + heads, counts) + _inside(n, counts), v, n)
    return out, at


def stream_values(data, offs, counts):
    rank, heads = ranks(counts), -(-counts // 4)
    first = np.repeat(offs[:-1], counts)
    n = (data[first + rank // 4].astype(np.int64) >> (2 * (rank % 4)) & 3) + 1
    return _gather(data, first + np.repeat(heads, counts) + _inside(n, counts), n)


def group_many(v: np.ndarray, offs: np.ndarray):
    """Groups of four: a control byte, then their data bytes."""
    n, counts = _sizes(v), np.diff(offs)
    rank = ranks(counts)
    at = starts_of(-(-counts // 4) + np.diff(starts_of(n)[offs]))
    out = np.zeros(int(at[-1]), np.uint8)
    place = np.repeat(at[:-1], counts) + _inside(n, counts) + rank // 4 + 1
    control = np.repeat(place[rank % 4 == 0] - 1, np.diff(np.append(np.flatnonzero(rank % 4 == 0), len(v))))
    np.bitwise_or.at(out, control, ((n - 1) << (2 * (rank % 4))).astype(np.uint8))
    _scatter(out, place, v, n)
    return out, at


def group_values(data, offs, counts):
    """Groups of all blocks in step: a control byte tells where the next one stands."""
    first = starts_of(counts)[:-1]
    start, size = np.zeros(int(counts.sum()), np.int64), np.ones(int(counts.sum()), np.int64)
    at, live = offs[:-1].copy(), np.flatnonzero(counts)
    for g in range(0, int(counts.max(initial=0)), 4):
        live = live[counts[live] > g]
        control = data[at[live]].astype(np.int64)
        place = at[live] + 1
        for j in range(4):
            own = counts[live] > g + j
            to = first[live[own]] + g + j
            n = (control[own] >> (2 * j) & 3) + 1
            start[to], size[to] = place[own], n
            place[own] += n
        at[live] = place
    return _gather(data, start, size)


def g8_many(v: np.ndarray, offs: np.ndarray):
    """Eight data bytes of whole values behind a descriptor, whose bit i is set where
    data byte i ends a value; unused bytes stay 0. All blocks fill groups in step."""
    n, counts = _sizes(v), np.diff(offs)
    used, group = np.full(len(counts), 8), np.full(len(counts), -1)
    end, own_group = np.zeros(len(v), np.int64), np.zeros(len(v), np.int64)
    live = np.flatnonzero(counts)
    for j in range(int(counts.max(initial=0))):
        live = live[counts[live] > j]
        at = offs[live] + j
        fits = used[live] + n[at] <= 8
        used[live] = np.where(fits, used[live], 0) + n[at]
        group[live] += ~fits
        end[at], own_group[at] = used[live], group[live]
    at = starts_of(9 * (group + 1))
    out = np.zeros(int(at[-1]), np.uint8)
    base = np.repeat(at[:-1], counts) + 9 * own_group
    np.bitwise_or.at(out, base, (1 << (end - 1)).astype(np.uint8))
    _scatter(out, base + 1 + end - n, v, n)
    return out, at


def g8_values(data, offs, counts):
    grid = np.ascontiguousarray(data).reshape(-1, 9)
    ends = np.flatnonzero(np.unpackbits(np.ascontiguousarray(grid[:, :1]), axis=1, bitorder="little").ravel())
    start = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
    start = np.where(start // 8 != ends // 8, ends // 8 * 8, start)  # a value never crosses groups
    return _gather(np.ascontiguousarray(grid[:, 1:]).ravel(), start, ends - start + 1)


def deflate_many(v, offs):
    data, at = varbyte_many(v, offs)
    raw = data.tobytes()
    parts = [zlib.compress(raw[a:b], 6) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
    return np.frombuffer(b"".join(parts), np.uint8), starts_of(np.array([len(p) for p in parts], np.int64))


def deflate_values(data, offs, counts):
    raw = data.tobytes()
    return varbyte_values(np.frombuffer(b"".join(zlib.decompress(raw[a:b]) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True)), np.uint8))[0]


CODECS: list[Codec] = [
    of_many("raw32", raw_many, raw_values),
    of_many("varbyte", varbyte_many, varbyte_back),
    of_many("masked_varbyte", varbyte_many, varbyte_back),
    of_many("stream_varbyte", stream_many, stream_values),
    of_many("group_varint", group_many, group_values),
    of_many("varint_g8", g8_many, g8_values),
    of_many("varbyte_deflate", deflate_many, deflate_values),
]
