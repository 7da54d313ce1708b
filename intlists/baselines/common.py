"""What all baseline codecs share. A codec turns an array of integers (at least 1,
below 2^32) into bytes and back; the number of integers is known to the reader.

Most codecs also work on many arrays at once, without a Python step for each value
or block: values of all blocks in one flat array with offsets, payloads in one byte
array with offsets. Where a format can only be read from left to right, all blocks
advance together."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Codec:
    name: str
    encode: Callable[[np.ndarray], bytes]
    decode: Callable[[bytes, int], np.ndarray]
    #: (values, offsets) -> (bytes, offsets)
    encode_many: Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]] | None = None
    #: (bytes, offsets, counts) -> values
    decode_many: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray] | None = None


def of_many(name: str, encode_many, decode_many) -> Codec:
    """A codec given by its form for many arrays."""

    def encode(v: np.ndarray) -> bytes:
        return encode_many(np.asarray(v, np.int64), np.array([0, len(v)]))[0].tobytes()

    def decode(raw: bytes, n: int) -> np.ndarray:
        return decode_many(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), np.array([n]))

    return Codec(name, encode, decode, encode_many, decode_many)


def bit_lengths(v: np.ndarray) -> np.ndarray:
    """Bits of each value; 0 has none."""
    v = np.asarray(v, np.uint64)
    if not v.size or int(v.max()) < 1 << 53:  # exact as floating point numbers
        return np.frexp(v.astype(np.float64))[1].astype(np.int64)
    high = v >> np.uint64(32)
    low = np.frexp((v & np.uint64(0xFFFFFFFF)).astype(np.float64))[1]
    return np.where(high > 0, np.frexp(high.astype(np.float64))[1] + 32, low).astype(np.int64)


def starts_of(n: np.ndarray) -> np.ndarray:
    """0 and the running sums of n."""
    out = np.zeros(len(n) + 1, np.int64)
    np.cumsum(n, out=out[1:])
    return out


def ranks(n: np.ndarray) -> np.ndarray:
    """0 .. n[0] - 1, 0 .. n[1] - 1, ..."""
    at = starts_of(n)
    return np.arange(at[-1]) - np.repeat(at[:-1], n)


def sums(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """The sum of each stretch of values."""
    return np.diff(starts_of(values)[offs])


class BitWriter:
    """Most significant bit first; values are written in bulk."""

    def __init__(self):
        self.values: list[int] = []
        self.widths: list[int] = []

    def put(self, value: int, width: int) -> None:
        if width:
            self.values.append(value)
            self.widths.append(width)

    def __len__(self) -> int:
        return sum(self.widths)

    def done(self) -> bytes:
        return fixed_bits(np.array(self.values, np.uint64), np.array(self.widths, np.int64))


def _words(values: np.ndarray, ends: np.ndarray, widths: np.ndarray, total: int) -> np.ndarray:
    """Bytes of `total` bits in which each value's last bit stands in front of its end."""
    own = widths > 0
    v, w = np.asarray(values, np.uint64)[own], np.minimum(widths[own], 64)
    begin = ends[own] - w
    word, shift = begin >> 6, 64 - (begin & 63) - w
    out = np.zeros((total >> 6) + 2, np.uint64)
    inside = shift >= 0
    np.bitwise_or.at(out, word[inside], v[inside] << shift[inside].astype(np.uint64))
    over = ~inside
    left = (-shift[over]).astype(np.uint64)
    np.bitwise_or.at(out, word[over], v[over] >> left)
    np.bitwise_or.at(out, word[over] + 1, v[over] << (np.uint64(64) - left))
    return out.astype(">u8").view(np.uint8)[: -(-total // 8)]


def fixed_bits(values: np.ndarray, widths: np.ndarray) -> bytes:
    """Concatenates values of given widths; of wider ones than 64 the front is zeros."""
    widths = np.asarray(widths, np.int64)
    if not len(widths) or not widths.any():
        return b""
    ends = np.cumsum(widths)
    return _words(values, ends, widths, int(ends[-1])).tobytes()


def bits_many(values: np.ndarray, widths: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same for stretches of values, each filled up to whole bytes: bytes, offsets."""
    bits = sums(widths, offs)
    at = starts_of(-(-bits // 8))
    n = np.diff(offs)
    ends = np.cumsum(widths) - np.repeat(starts_of(bits)[:-1], n) + np.repeat(8 * at[:-1], n)
    return _words(values, ends, np.asarray(widths, np.int64), int(8 * at[-1])), at


def headed(head: np.ndarray, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One byte in front of each stretch of bytes."""
    n = np.diff(offs)
    at = starts_of(n + 1)
    out = np.empty(int(at[-1]), np.uint8)
    out[at[:-1]] = head
    out[np.repeat(at[:-1] + 1, n) + ranks(n)] = data
    return out, at


def joined(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Stretches of bytes put behind each other, the first of all parts in front: bytes, offsets."""
    sizes = [np.diff(offs) for _, offs in parts]
    at = starts_of(sum(sizes))
    out, to = np.empty(int(at[-1]), np.uint8), at[:-1].copy()
    for (data, _), n in zip(parts, sizes, strict=True):
        out[np.repeat(to, n) + ranks(n)] = data
        to += n
    return out, at


class Bits:
    """Reads numbers of up to 57 bits at any places of a byte array at once."""

    def __init__(self, data: np.ndarray):
        padded = np.zeros(len(data) + 16, np.uint8)
        padded[: len(data)] = data
        self._kept = padded
        self._words = np.ndarray((len(data) + 9,), ">u8", padded.data, 0, (1,))

    def ahead(self, at: np.ndarray) -> np.ndarray:
        """57 bits or more from each bit place on, at the top of 64."""
        return self._words[at >> 3].astype(np.uint64) << (at & 7).astype(np.uint64)

    def get(self, at: np.ndarray, width: np.ndarray) -> np.ndarray:
        x = self.ahead(at) >> (np.uint64(64) - np.maximum(width, 1).astype(np.uint64))
        return np.where(width > 0, x, np.uint64(0)).astype(np.int64)

    def zeros(self, at: np.ndarray) -> np.ndarray:
        """Zeros in front of the next one."""
        out = np.zeros(len(at), np.int64)
        open_ = np.arange(len(at))
        while len(open_):
            top = (self.ahead(at[open_] + out[open_]) >> np.uint64(32)).astype(np.float64)
            n = 32 - np.frexp(top)[1]
            out[open_] += n
            open_ = open_[n == 32]
        return out


class BitReader:
    def __init__(self, raw: bytes):
        self.bits = np.unpackbits(np.frombuffer(raw, np.uint8))
        self.at = 0

    def get(self, width: int) -> int:
        out = 0
        for b in self.bits[self.at : self.at + width].tolist():
            out = out << 1 | b
        self.at += width
        return out

    def unary(self) -> int:
        """Zeros in front of the next one."""
        n = int(np.argmax(self.bits[self.at :]))
        self.at += n + 1
        return n


def unpack_bits(raw: bytes, width: int, n: int) -> np.ndarray:
    if not width or not n:
        return np.zeros(n, np.int64)
    return Bits(np.frombuffer(raw, np.uint8)).get(np.arange(n) * width, np.full(n, width))


def varbyte_many(values: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Seven bits a byte, low ones first; the top bit marks the last byte of a value."""
    v = np.asarray(values, np.uint64)
    n = np.maximum(-(-bit_lengths(v) // 7), 1)
    out = ((np.repeat(v, n) >> (ranks(n) * 7).astype(np.uint64)) & np.uint64(127)).astype(np.uint8)
    ends = starts_of(n)
    out[ends[1:] - 1] |= 128
    return out, ends[offs]


def varbyte_values(b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All values of bytes that hold whole ones, and their ends: stop bits give the
    ends, shifted payloads are summed."""
    ends = np.flatnonzero(b & 128) + 1
    if not len(ends):
        return np.zeros(0, np.int64), ends
    size = np.diff(ends, prepend=0)
    b = b[: ends[-1]]
    part = (b & 127).astype(np.int64) << (7 * ranks(size))
    return np.add.reduceat(part, ends - size), ends


def put_varbyte(values: np.ndarray) -> bytes:
    return varbyte_many(values, np.array([0, len(values)]))[0].tobytes()


def get_varbyte(raw: bytes, n: int) -> tuple[np.ndarray, int]:
    """n values and the bytes they took. A value has at most ten bytes."""
    if not n:
        return np.zeros(0, np.int64), 0
    b = np.frombuffer(raw[: 10 * n], np.uint8)
    ends = np.flatnonzero(b & 128)[:n] + 1
    return varbyte_values(b[: ends[-1]])[0], int(ends[-1])
