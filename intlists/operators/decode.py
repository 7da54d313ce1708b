"""Decoding: unit streams back to values, for many blocks at once."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.baselines import registry
from intlists.baselines.common import ranks, starts_of
from intlists.operators import layout as L
from intlists.operators.codebook import Book
from intlists.operators.encode import unpack
from intlists.schemas import BLOCKS


def kernel(payloads: list[bytes], units: np.ndarray, book: Book, lay: L.Layout, copy: str = "constant") -> tuple[np.ndarray, dict]:
    """Values (blocks x size) and counters. A patch may look like a code, so code
    places are found left to right, in step over all blocks; each step tests the
    exceptions once and copies whole rows of `width` symbols for the rest
    ("constant"), or exactly the symbols of the target ("variable"); "flat" is
    flat_kernel, the fastest here."""
    if copy == "flat":
        return flat_kernel(payloads, units, book, lay)
    rows, size, width = len(payloads), book.size, book.width
    grid = np.zeros((rows, int(units.max(initial=0)) + book.escapes + 1), np.int64)
    for i, p in enumerate(payloads):
        grid[i, : units[i]] = unpack(p, book.b, int(units[i]))
    out = np.ones((rows, size + width), lay.symbols.dtype)
    lengths = book.lengths()
    first = book.first_target
    read, at, live = np.zeros(rows, np.int64), np.zeros(rows, np.int64), np.arange(rows)
    span = np.arange(width)
    count = {"codes": 0, "patches": 0, "copied": 0, "used": 0, "runs": 0}
    while len(live):
        code = grid[live, read[live]]
        count["codes"] += len(live)
        read[live] += 1
        plain = code >= first
        r, c = live[plain], code[plain] - first
        if len(r):
            n = lay.lengths[c]
            if copy == "constant":
                out[r[:, None], at[r][:, None] + span] = lay.symbols[lay.starts[c][:, None] + span]
                count["copied"] += len(r) * width
            else:
                for m in np.unique(n):
                    own = n == m
                    ro, co = r[own], c[own]
                    k = span[:m]
                    out[ro[:, None], at[ro][:, None] + k] = lay.symbols[lay.starts[co][:, None] + k]
                count["copied"] += int(n.sum())
            count["used"] += int(n.sum())
            at[r] += n
        odd = ~plain
        if odd.any():
            r, c = live[odd], code[odd]
            esc = c < book.escapes
            re, ce = r[esc], c[esc]
            if len(re):
                v = np.zeros(len(re), np.int64)
                for k in range(book.escapes):
                    more = ce >= k
                    v[more] = (v[more] << book.b) | grid[re[more], read[re[more]]]
                    read[re[more]] += 1
                out[re, at[re]] = v + 1
                at[re] += 1
                count["patches"] += int((ce + 1).sum())
            rr, cr = r[~esc], c[~esc]
            for run in np.unique(cr):
                own = rr[cr == run]
                k = np.arange(lengths[run])
                out[own[:, None], at[own][:, None] + k] = 1
                at[own] += lengths[run]
                count["runs"] += len(own)
        live = live[at[live] < size]
    return out[:, :size], count


def code_places(u: np.ndarray, escapes: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of escape codes in units, and how many patch units follow each. A unit that
    looks like an escape is one unless a patch covers it. Such units closer together
    than a patch is long form a chain; all chains are walked together."""
    c = np.flatnonzero(u < escapes)
    if not len(c):
        return c, c
    k = u[c].astype(np.int64) + 1
    start = np.ones(len(c), bool)
    start[1:] = np.diff(c) > escapes
    chain = np.cumsum(start)
    nxt, end = np.arange(1, len(c) + 1), c + k
    for j in range(1, escapes + 1):
        nxt[:-j] += c[j:] <= end[:-j]
    real, at = np.zeros(len(c), bool), np.flatnonzero(start)
    while len(at):
        real[at] = True
        to = nxt[at]
        at, to = at[to < len(c)], to[to < len(c)]
        at = to[chain[to] == chain[at]]
    return c[real], k[real]


def patched(u: np.ndarray, b: int, escapes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A mask of the units that are codes, the places of escapes, their patch units and values."""
    is_code = np.ones(len(u), bool)
    place, k = code_places(u, escapes)
    values = np.zeros(len(place), np.int64)
    for j in range(escapes):
        own = k > j
        is_code[place[own] + 1 + j] = False
        values[own] = values[own] << b | u[place[own] + 1 + j]
    return is_code, place, k, values + 1


def flat_units(payloads: list[bytes], units: np.ndarray, b: int) -> np.ndarray:
    """Units of all blocks behind each other."""
    if b in (8, 16):
        return np.frombuffer(b"".join(payloads), np.uint8 if b == 8 else "<u2")
    return np.concatenate([np.zeros(0, np.int64), *(unpack(p, b, int(n)) for p, n in zip(payloads, units, strict=True))])


#: Units that are decoded at once, so that what they become stays in a core's cache.
CHUNK = 1 << 15
#: Integers a code from which whole copies are cheaper than fetching symbol by symbol.
LONG = 6


@dataclass
class Ready:
    """What the flat kernel needs of a book and its layout, made once: for every code where
    its copy starts, a window of `width` symbols from each place of the layout on, which
    of a copy's symbols count, and into how many copies of ones a run is cut."""

    starts: np.ndarray
    symbols: np.ndarray
    windows: np.ndarray
    counts: np.ndarray
    lengths: np.ndarray
    cuts: np.ndarray

    @classmethod
    def of(cls, book: Book, lay: L.Layout) -> Ready:
        if lay.ready is None:
            width = max(book.width, 1)
            symbols = np.concatenate([lay.symbols, np.ones(max(2 * width, book.size), lay.symbols.dtype)])
            ones = len(lay.symbols)
            lengths = book.lengths()
            lengths[: book.escapes] = 1
            cuts = -(-np.array([1] * book.escapes + list(book.runs) + [1] * len(lay.starts)) // width)
            cuts[: book.escapes], cuts[book.first_target :] = 1, 1
            starts = np.concatenate([np.full(book.first_target, ones), lay.starts]).astype(np.int32)
            counts = np.arange(width) < np.minimum(lengths, width)[:, None]
            lay.ready = cls(starts, symbols, np.lib.stride_tricks.sliding_window_view(symbols, width), counts, lengths.astype(np.int32), cuts)
        return lay.ready


def flat_kernel(payloads: list[bytes], units: np.ndarray, book: Book, lay: L.Layout) -> tuple[np.ndarray, dict]:
    """The same values without a step for each code: units of many blocks form one array,
    patches are told from codes, all codes copy `width` symbols at once, and a mask keeps
    as many of each copy as the target is long. A run is as many copies of ones. Where
    codes stand for few integers, one gather fetches just the symbols in use."""
    ready = Ready.of(book, lay)
    out = np.empty(len(payloads) * book.size, lay.symbols.dtype)
    count = {"codes": 0, "patches": 0, "copied": 0, "used": 0, "runs": 0}
    ends = np.cumsum(units)
    a = at = 0
    while a < len(payloads):
        e = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + CHUNK, "right")))
        u = flat_units(payloads[a:e], units[a:e], book.b)
        is_code, place, k, values = patched(u, book.b, book.escapes)
        codes = u[is_code] if len(place) else u
        runs = int((codes < book.first_target).sum()) - len(place)
        n = ready.lengths.take(codes)
        begin = n.cumsum(dtype=np.int32) - n
        if book.size * (e - a) >= LONG * len(codes):
            copies = np.repeat(codes, ready.cuts.take(codes)) if runs else codes
            part = ready.windows[ready.starts.take(copies)]
            copied = part.size
            part = part[ready.counts.take(copies, axis=0)]
        else:
            here = np.repeat(ready.starts.take(codes) - begin, n)
            here += np.arange(len(here), dtype=np.int32)
            part = ready.symbols.take(here)
            copied = len(part)
        if len(place):  # escapes stand before as many patch units as all earlier ones have
            part[begin[place - (np.cumsum(k) - k)]] = values
        out[at : at + len(part)] = part
        at += len(part)
        for name, x in (("codes", len(codes)), ("patches", int(k.sum())), ("copied", copied), ("used", len(part)), ("runs", runs)):
            count[name] += x
        a = e
    return out.reshape(len(payloads), book.size), count


def layouts(books: dict[str, dict[int, Book]], kind: str) -> dict[str, dict[int, L.Layout]]:
    return {stream: L.overlapped_shared(own)[0] if kind == "shared" else L.per_context(own, kind) for stream, own in books.items()}


def decode_rows(streams: np.ndarray, sel: np.ndarray, units: np.ndarray, counts: np.ndarray, payload: pa.Array, books, lay, size: int, copy: str, tail: str) -> tuple[np.ndarray, np.ndarray]:
    """Values of all blocks behind each other, and offsets. streams: a mask of docids."""
    offs = starts_of(counts)
    out = np.zeros(int(offs[-1]), np.int64)
    data, place = registry.raw_of(payload)
    raw = data.tobytes()
    for stream, own in books.items():
        for s, book in own.items():
            at = np.flatnonzero((streams == (stream == "docids")) & (sel == s))
            if len(at):
                parts = [raw[a:b] for a, b in zip(place[at].tolist(), place[at + 1].tolist(), strict=True)]
                out[offs[at][:, None] + np.arange(size)] = kernel(parts, units[at], book, lay[stream][s], copy)[0]
    at = np.flatnonzero(sel < 0)
    if len(at):
        n = np.diff(place)[at]
        own = data[np.repeat(place[at], n) + ranks(n)]
        out[np.repeat(offs[at], counts[at]) + ranks(counts[at])] = registry.decode_batch(registry.CODECS[tail], own, starts_of(n), counts[at])
    return out, offs


def decode(encoded: DataFrame, books: dict[str, dict[int, Book]], kind: str = "packed", copy: str = "flat", tail: str = "interp", documents: bool = False) -> DataFrame:
    """BLOCKS rows of encoded ones, full blocks and tails. Layouts are built once and
    broadcast. With `documents`, rows of docids hold documents instead of gaps."""
    shipped = encoded.sparkSession.sparkContext.broadcast((books, layouts(books, kind)))
    size = next(iter(next(iter(books.values())).values())).size

    def run(batches):
        own, lay = shipped.value
        for batch in batches:
            if not batch.num_rows:
                continue
            col = lambda c: np.asarray(batch.column(c)).astype(np.int64)  # noqa: B023, E731
            streams, counts = registry.is_docids(batch.column("stream")), col("n")
            vals, offs = decode_rows(streams, col("selector"), col("units"), counts, batch.column("payload"), own, lay, size, copy, tail)
            if documents:
                vals = registry.absolute(vals, counts, streams, col("base"))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("stream", "list_id", "block_no", "n", "base", "last")), registry.lists(vals, offs)],
                names=["stream", "list_id", "block_no", "n", "base", "last", "vals"],
            )

    needed = ["stream", "list_id", "block_no", "n", "base", "last", "selector", "units", "payload"]
    return encoded.select(*needed).mapInArrow(run, BLOCKS)


def units_frame(encoded: DataFrame, books: dict[str, dict[int, Book]]) -> DataFrame:
    """stream, list_id, block_no, selector, codes array<int>, patches array<bigint>: the
    logical form of payloads, with the value of each escape in `patches` at its code's place."""
    shipped = encoded.sparkSession.sparkContext.broadcast(books)

    def run(batches):
        own = shipped.value
        for batch in batches:
            if not batch.num_rows:
                continue
            streams, sel = np.array(batch.column("stream").to_pylist(), object), np.asarray(batch.column("selector"))
            units, raw = np.asarray(batch.column("units")).astype(np.int64), batch.column("payload").to_pylist()
            codes, patches, order = [], [], []
            for key in set(zip(streams.tolist(), sel.tolist(), strict=True)):
                at, book = np.flatnonzero((streams == key[0]) & (sel == key[1])), own[key[0]][key[1]]
                u = flat_units([raw[i] for i in at], units[at], book.b)
                is_code, place, k, values = patched(u, book.b, book.escapes)
                offs = starts_of(is_code)[starts_of(units[at])]
                found = np.zeros(int(offs[-1]), np.int64)
                found[place - (np.cumsum(k) - k)] = values
                offs = pa.array(offs.astype(np.int32))
                codes.append(pa.ListArray.from_arrays(offs, pa.array(u[is_code].astype(np.int32))))
                patches.append(pa.ListArray.from_arrays(offs, pa.array(found, mask=found == 0)))
                order.append(at)
            back = pa.array(np.argsort(np.concatenate(order), kind="stable"))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("stream", "list_id", "block_no", "n", "base", "last", "selector")), pa.concat_arrays(codes).take(back), pa.concat_arrays(patches).take(back)],
                names=["stream", "list_id", "block_no", "n", "base", "last", "selector", "codes", "patches"],
            )

    schema = "stream string, list_id bigint, block_no bigint, n int, base bigint, last bigint, selector int, codes array<int>, patches array<bigint>"
    return encoded.mapInArrow(run, schema)


def decode_relational(logical: DataFrame, codebook: DataFrame) -> DataFrame:
    """BLOCKS rows from the logical form by joins and aggregates alone. codebook:
    CODEBOOK rows, context = selector (or -1 for all); at most 2^b rows a book."""
    rows = logical.select("stream", "list_id", "block_no", "n", "base", "last", "selector", F.posexplode(F.arrays_zip("codes", "patches")).alias("pos", "x"))
    book = codebook.select("stream", F.col("context").alias("selector"), F.col("code").alias("own"), "kind", "len", "target")
    rows = rows.select("*", F.col("x.codes").alias("own"), F.col("x.patches").alias("patch")).join(book, ["stream", "selector", "own"])
    ones = F.array_repeat(F.lit(1).cast("bigint"), F.col("len"))
    part = F.when(F.col("kind") == "target", F.col("target")).when(F.col("kind") == "run", ones).otherwise(F.array("patch"))
    return rows.groupBy("stream", "list_id", "block_no", "n", "base", "last").agg(
        F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("pos", part.alias("part")))), lambda s: s["part"])).alias("vals")
    )
