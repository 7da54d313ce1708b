"""Encoding blocks: units, packing, contexts and the choice of a book.

A selector names the book of a block: context number for codes of the wide
width, 64 + context for the narrow one. Escapes write value - 1 in units of b
bits, high unit first, right behind their code. All blocks of a batch are parsed,
chosen for and written together.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.baselines import registry
from intlists.baselines.common import bits_many, ranks, starts_of
from intlists.operators import context as X
from intlists.operators import parse as parser
from intlists.operators.codebook import Book
from intlists.schemas import ENCODED

NARROW = 64
#: The selector of tails.
TAIL = -1


def units_of(vals: np.ndarray, codes: np.ndarray, book: Book) -> np.ndarray:
    """The unit stream of one block: codes with patches inline."""
    step = np.where(codes < book.escapes, 1, book.lengths()[codes])
    at = np.cumsum(step) - step
    patch = np.where(codes < book.escapes, codes + 1, 0)
    j = ranks(1 + patch)
    shift = book.b * (np.repeat(patch, 1 + patch) - j)
    v = np.repeat(vals[at] - 1, 1 + patch)
    return np.where(j == 0, np.repeat(codes, 1 + patch), (v >> shift) & ((1 << book.b) - 1))


def pack(units: np.ndarray, b: int) -> bytes:
    if b == 8:
        return units.astype(np.uint8).tobytes()
    if b == 16:
        return units.astype("<u2").tobytes()
    bits = (units[:, None] >> np.arange(b - 1, -1, -1)) & 1
    return np.packbits(bits.astype(np.uint8).ravel()).tobytes()


def unpack(raw: bytes, b: int, n: int) -> np.ndarray:
    if b == 8:
        return np.frombuffer(raw, np.uint8)[:n].astype(np.int64)
    if b == 16:
        return np.frombuffer(raw, "<u2")[:n].astype(np.int64)
    bits = np.unpackbits(np.frombuffer(raw, np.uint8))[: n * b].reshape(n, b).astype(np.int64)
    return bits @ (1 << np.arange(b - 1, -1, -1))


def candidates(vals: np.ndarray, books: dict[int, Book], mode: str, context: str) -> dict[int, np.ndarray]:
    """selector -> which blocks are parsed with its book."""
    n = len(vals)
    if mode == "single":
        return {s: np.ones(n, bool) for s in books}
    own = X.of(context, vals) if n else np.zeros(0, int)
    allowed = {s: (own == s % NARROW) | (mode == "exhaustive") for s in books}
    lost = ~np.any(list(allowed.values()), axis=0)
    if lost.any():  # a context without a book of its own may use any
        allowed = {s: m | lost for s, m in allowed.items()}
    return allowed


def choose(vals: np.ndarray, books: dict[int, Book], mode: str, method: str, context: str = "loglog") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Selector of each block, where its codes begin, and the codes there.

    single: the only book; by_context: the books (one or two widths) of the block's
    context; exhaustive: all. The fewest bits win, then the lowest selector."""
    n, allowed = len(vals), candidates(vals, books, mode, context)
    best, pick = np.full(n, np.iinfo(np.int64).max), np.full(n, -1)
    used, code = np.zeros(vals.shape, bool), np.zeros(vals.shape, np.int64)
    for s in sorted(books):
        rows = np.flatnonzero(allowed[s])
        if not len(rows):
            continue
        u, c, units = parser.places(vals[rows], books[s], method)
        better = units * books[s].b < best[rows]
        rows = rows[better]
        best[rows], pick[rows], used[rows], code[rows] = (units * books[s].b)[better], s, u[better], c[better]
    return pick, used, code


def written(vals: np.ndarray, used: np.ndarray, code: np.ndarray, b: np.ndarray, escapes: np.ndarray):
    """Units of all blocks: number of codes and units of each, payload bytes and offsets.
    b and escapes: those of each block's book."""
    codes, v = code[used], vals[used]
    n = used.sum(1)
    width = np.repeat(b, n)
    patch = np.where(codes < np.repeat(escapes, n), codes + 1, 0)
    at = starts_of(1 + patch)
    units = np.zeros(int(at[-1]), np.int64)
    units[at[:-1]] = codes
    for j in range(int(patch.max(initial=0))):
        own = np.flatnonzero(patch > j)
        shift = width[own] * (patch[own] - 1 - j)
        units[at[own] + 1 + j] = ((v[own] - 1) >> shift) & ((1 << width[own]) - 1)
    first = at[starts_of(n)]
    n_units = np.diff(first)
    each = np.repeat(b, n_units)
    if np.isin(b, (8, 16)).all():  # whole bytes, low one first
        place = starts_of(n_units * b // 8)
        to = np.repeat(place[:-1], n_units) + ranks(n_units) * (each // 8)
        data = np.zeros(int(place[-1]), np.uint8)
        data[to] = units & 255
        wide = each == 16
        data[to[wide] + 1] = units[wide] >> 8
    else:
        low_first = np.where(each == 16, (units & 255) << 8 | units >> 8, units)
        data, place = bits_many(low_first, each, first)
    return n, n_units, data, place


def rows_of(flat: np.ndarray, offs: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of some of the lists."""
    n = np.diff(offs)[rows]
    return flat[np.repeat(offs[rows], n) + ranks(n)], starts_of(n)


def encode(blocks: DataFrame, books: dict[str, dict[int, Book]], mode: str = "single", method: str = "greedy", tail: str = "interp", context: str = "loglog") -> DataFrame:
    """blocks: block rows, full ones of one size and tails; books: stream -> selector ->
    Book. Returns ENCODED rows (nbytes counts the selector byte where there is a choice).
    Tails are written by the codec `tail`, with selector -1."""
    shipped = blocks.sparkSession.sparkContext.broadcast(books)
    size = next(iter(next(iter(books.values())).values())).size
    columns = ["stream", "list_id", "block_no", "n", "base", "last", "vals"]

    def run(batches):
        own = shipped.value
        extra = int(len(next(iter(own.values()))) > 1)
        for batch in batches:
            if not batch.num_rows:
                continue
            flat, offs = registry.values_of(batch.column(6))
            counts = np.diff(offs)
            streams = registry.is_docids(batch.column(0))
            select, codes, units = np.full(len(counts), TAIL), np.zeros(len(counts), np.int64), np.zeros(len(counts), np.int64)
            parts, order = [], []
            for stream in own:
                at = np.flatnonzero((counts == size) & (streams == (stream == "docids")))
                if not len(at):
                    continue
                vals = rows_of(flat, offs, at)[0].reshape(-1, size)
                pick, used, code = choose(vals, own[stream], mode, method, context)
                known = np.array([(s, x.b, x.escapes) for s, x in own[stream].items()])
                known = known[np.argsort(known[:, 0])]
                of = known[np.searchsorted(known[:, 0], pick)]
                codes[at], units[at], data, place = written(vals, used, code, of[:, 1], of[:, 2])
                select[at] = pick
                parts.append(registry.binary(data, place))
                order.append(at)
            at = np.flatnonzero(counts != size)
            parts.append(registry.binary(*registry.encode_batch(registry.CODECS[tail], *rows_of(flat, offs, at))))
            order.append(at)
            payload = pa.concat_arrays(parts).take(pa.array(np.argsort(np.concatenate(order), kind="stable")))
            nbytes = np.asarray(pa.compute.binary_length(payload)).astype(np.int64) + np.where(select == TAIL, 0, extra)
            codec = pa.array(np.where(select == TAIL, tail, "tdict").tolist(), pa.string())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:6], pa.array(select, pa.int32()), codec, pa.array(codes, pa.int32()), pa.array(units, pa.int32()), pa.array(nbytes), payload],
                names=[c.split()[0] for c in ENCODED.split(", ")],
            )

    return blocks.select(*columns).mapInArrow(run, ENCODED)


def count_parses(full: DataFrame, books: dict[str, dict[int, Book]], mode: str, context: str = "loglog") -> DataFrame:
    """stream, list_id, block_no, parses: how many books encoding tries on each block."""
    shipped = full.sparkSession.sparkContext.broadcast(books)

    def run(batches):
        for batch in batches:
            streams = registry.is_docids(batch.column(0))
            parses = np.zeros(batch.num_rows, np.int64)
            for stream, own in shipped.value.items():
                at = np.flatnonzero(streams == (stream == "docids"))
                if len(at):
                    vals = matrix(batch.column(3), next(iter(own.values())).size)[at]
                    parses[at] = sum(m.astype(np.int64) for m in candidates(vals, own, mode, context).values())
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(parses)], names=["stream", "list_id", "block_no", "parses"])

    return full.select("stream", "list_id", "block_no", "vals").mapInArrow(run, "stream string, list_id bigint, block_no bigint, parses bigint")


def sizes(full: DataFrame, books: list[dict[str, Book]], method: str = "greedy") -> DataFrame:
    """number, stream, ints, nbytes: payload bytes of full blocks under each of several
    books a stream, all parsed in one pass and without payloads. number: place in `books`."""
    shipped = full.sparkSession.sparkContext.broadcast(books)

    def run(batches):
        for batch in batches:
            streams, rows = registry.is_docids(batch.column(0)), []
            for stream in ("docids", "freqs"):
                at = np.flatnonzero(streams == (stream == "docids"))
                for i, own in enumerate(shipped.value if len(at) else ()):
                    vals = matrix(batch.column(1), own[stream].size)[at]
                    units = parser.places(vals, own[stream], method)[2]
                    rows.append((i, stream, vals.size, int((-(-units * own[stream].b // 8)).sum())))
            columns = list(zip(*rows, strict=True)) or [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (pa.int32(), pa.string(), pa.int64(), pa.int64()), strict=True)], names=["number", "stream", "ints", "nbytes"])

    rows = full.select("stream", "vals").mapInArrow(run, "number int, stream string, ints bigint, nbytes bigint")
    return rows.groupBy("number", "stream").agg(F.sum("ints").alias("ints"), F.sum("nbytes").alias("nbytes"))


def matrix(column: pa.Array, size: int) -> np.ndarray:
    flat = column.flatten()
    return np.asarray(flat, dtype=np.int64).reshape(-1, size)


def parse_units(full: DataFrame, books: dict[str, Book], method: str) -> DataFrame:
    """stream, list_id, block_no, codes, units of each block, without payloads."""
    shipped = full.sparkSession.sparkContext.broadcast(books)

    def run(batches):
        for batch in batches:
            streams = np.array(batch.column(0).to_pylist(), object)
            codes, units = np.zeros(len(streams), np.int64), np.zeros(len(streams), np.int64)
            for stream, book in shipped.value.items():
                at = np.flatnonzero(streams == stream)
                if len(at):
                    used, _, u = parser.places(matrix(batch.column(3), book.size)[at], book, method)
                    codes[at], units[at] = used.sum(1), u
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(codes), pa.array(units)], names=["stream", "list_id", "block_no", "codes", "units"])

    return full.select("stream", "list_id", "block_no", "vals").mapInArrow(run, "stream string, list_id bigint, block_no bigint, codes bigint, units bigint")
