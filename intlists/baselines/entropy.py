"""Entropy coding of byte-folded values with 64 (largest, median) contexts.

Values below 2^32 fold to a byte: up to 192 themselves, larger ones as a class
byte (191 + extra bytes) behind which whole low bytes follow unmodelled. A
context's frequencies are scaled to 2^12; coding is range ANS with 32-bit
states and 16-bit renormalisation, many blocks side by side.
"""

from __future__ import annotations

import numpy as np

from intlists.baselines.common import ranks, starts_of

SCALE_BITS, LOW = 12, 1 << 16
DIRECT = 192


def fold(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols below 256 and how many raw bytes follow each."""
    v = np.asarray(v, np.int64)
    extra = np.zeros(v.shape, np.int64)
    x = v - DIRECT
    big = x >= 0
    extra[big] = 1
    for k in (1, 2, 3):
        extra[big & (x >= 1 << (8 * k))] = k + 1
    return np.where(big, DIRECT - 1 + extra, v - 1), extra


def context_of(v: np.ndarray) -> np.ndarray:
    """Rows of a matrix: 8 classes of the largest times 8 of the lower median."""
    from intlists.baselines.common import bit_lengths

    top = np.minimum(bit_lengths(v.max(1)) // 4, 7)
    mid = np.minimum(bit_lengths(np.sort(v, 1)[:, (v.shape[1] - 1) // 2]) // 4, 7)
    return top * 8 + mid


def scaled(counts: np.ndarray) -> np.ndarray:
    """Frequencies that sum to 2^SCALE_BITS, none of a symbol that occurs 0."""
    total = 1 << SCALE_BITS
    f = np.maximum(counts * total // max(int(counts.sum()), 1), counts > 0).astype(np.int64)
    while f.sum() > total:
        f[np.argmax(f)] -= min(f.sum() - total, max(1, int(f.max()) // 2))
    f[np.argmax(f)] += total - f.sum()
    return f


def tables(models: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Frequencies, starts and the symbol of each slot, one row a model."""
    freq = np.array(models, np.int64).reshape(-1, 256)
    start = np.zeros((len(freq), 257), np.int64)
    np.cumsum(freq, 1, out=start[:, 1:])
    slots = np.array([np.repeat(np.arange(256), f) for f in freq], np.int64).reshape(-1, 1 << SCALE_BITS)
    return freq, start[:, :256], slots


def encode_many(v: np.ndarray, model: np.ndarray, freq: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Payloads of matrix rows, each under its own row of freq and start: bytes, offsets.
    A payload is its code's length (2 bytes), the last state (4), the words, then raw low bytes."""
    rows, size = v.shape
    sym, extra = fold(v)
    state = np.full(rows, LOW, np.int64)
    who, what = [], []
    for i in range(size - 1, -1, -1):
        f, c = freq[model, sym[:, i]], start[model, sym[:, i]]
        over = np.flatnonzero(state >= (f << (32 - SCALE_BITS)))
        who.append(over)
        what.append(state[over] & 65535)
        state[over] >>= 16
        state = (state // f << SCALE_BITS) + state % f + c
    # The decoder reads the words in the opposite order.
    owner, word = np.concatenate(who[::-1] or [np.zeros(0, np.int64)]), np.concatenate(what[::-1] or [np.zeros(0, np.int64)])
    order = np.argsort(owner, kind="stable")
    owner, word = owner[order], word[order]
    n_words, n_raw = np.bincount(owner, minlength=rows), extra.sum(1)
    code = 4 + 2 * n_words
    at = starts_of(2 + code + n_raw)
    out = np.zeros(int(at[-1]), np.uint8)
    for k in range(2):
        out[at[:-1] + k] = code >> (8 * k) & 255
        out[np.repeat(at[:-1] + 6, n_words) + 2 * ranks(n_words) + k] = word >> (8 * k) & 255
    for k in range(4):
        out[at[:-1] + 2 + k] = state >> (8 * k) & 255
    long = np.flatnonzero(extra.ravel())
    n = extra.ravel()[long]
    place = np.repeat(at[:-1] + 2 + code, n_raw) + ranks(n_raw)
    out[place] = (np.repeat(v.ravel()[long] - DIRECT, n) >> (8 * ranks(n))) & 255
    return out, at


def decode_many(data: np.ndarray, offs: np.ndarray, size: int, model: np.ndarray, freq: np.ndarray, start: np.ndarray, slots: np.ndarray) -> np.ndarray:
    """Rows of values. All rows advance together, one value a step."""
    rows = len(offs) - 1
    padded = np.concatenate([data, np.zeros(8, np.uint8)]).astype(np.int64)
    at = offs[:-1]
    ends = at + 2 + (padded[at] | padded[at + 1] << 8)
    state = sum(padded[at + 2 + k] << (8 * k) for k in range(4)) if rows else np.zeros(0, np.int64)
    at = at + 6
    sym = np.zeros((size, rows), np.int64)
    for i in range(size):
        slot = state & ((1 << SCALE_BITS) - 1)
        s = slots[model, slot]
        sym[i] = s
        state = freq[model, s] * (state >> SCALE_BITS) + slot - start[model, s]
        low = np.flatnonzero(state < LOW)
        state[low] = state[low] << 16 | padded[at[low]] | padded[at[low] + 1] << 8
        at[low] += 2
    sym = sym.T
    out = sym + 1
    extra = np.maximum(sym - DIRECT + 1, 0)
    long = np.flatnonzero(extra.ravel())
    n = extra.ravel()[long]
    owner = long // max(size, 1)
    before = starts_of(n)
    place = ends[owner] + before[:-1] - before[np.searchsorted(owner, np.arange(rows))][owner] if len(long) else long
    value = np.zeros(len(long), np.int64)
    for k in range(4):
        own = n > k
        value[own] |= padded[place[own] + k] << (8 * k)
    out[owner, long % max(size, 1)] = np.where(n > 0, value + DIRECT, 0)
    return out


def encode_rows(v: np.ndarray, freq: np.ndarray) -> list[bytes]:
    """Payloads of matrix rows that share one context."""
    f, start, _ = tables([freq])
    data, at = encode_many(v, np.zeros(len(v), np.int64), f, start)
    return [data[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]


def decode_rows(payloads: list[bytes], size: int, freq: np.ndarray) -> np.ndarray:
    offs = starts_of(np.array([len(p) for p in payloads], np.int64))
    return decode_many(np.frombuffer(b"".join(payloads), np.uint8), offs, size, np.zeros(len(payloads), np.int64), *tables([freq]))
