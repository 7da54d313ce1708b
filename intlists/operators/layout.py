"""Physical dictionaries: rectangular, packed, overlapped, and shared overlapped.

Built on the driver from at most 2^b targets a book; the input's size never
matters. `starts` and `lengths` are per target; `symbols` is one array with
width - 1 fillers behind it, so that a copy of a fixed width is legal anywhere.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from intlists.operators.codebook import Book

WORD = 4


@dataclass
class Layout:
    kind: str
    width: int
    starts: np.ndarray
    lengths: np.ndarray
    symbols: np.ndarray
    #: Bytes as the published tables count them: words of starts (with the length in
    #: one byte of it) or of lengths, and symbols.
    nbytes: int
    #: What the decode kernel derives from it once.
    ready: object = field(default=None, repr=False, compare=False)

    def target(self, i: int) -> tuple[int, ...]:
        return tuple(self.symbols[self.starts[i] : self.starts[i] + self.lengths[i]].tolist())


def _made(kind, book: Book, starts, symbols, nbytes) -> Layout:
    padded = np.concatenate([np.asarray(symbols, np.int64), np.zeros(max(book.width - 1, 0), np.int64)])
    if book.value_bits <= 32:
        padded = padded.astype(np.uint32)
    return Layout(kind, book.width, np.asarray(starts, np.int64), np.array([len(t) for t in book.targets], np.int64), padded, nbytes)


def rectangular(book: Book, full: bool = True) -> Layout:
    """width symbols and a length word a code; all 2^b codes if `full`, else those in use."""
    symbols = np.zeros((len(book.targets), book.width), np.int64)
    for i, t in enumerate(book.targets):
        symbols[i, : len(t)] = t
    rows = 1 << book.b if full else len(book)
    return _made("rectangular", book, np.arange(len(book.targets)) * book.width, symbols.ravel(), WORD * rows * (book.width + 1))


def packed(book: Book) -> Layout:
    """No padding, and no target that another one starts with. In lexicographic
    order such a target stands right in front of one that it starts."""
    order = sorted(range(len(book.targets)), key=lambda i: book.targets[i])
    starts = np.zeros(len(book.targets), np.int64)
    symbols: list[int] = []
    covered: list[int] = []
    for k, here in enumerate(order):
        following = order[k + 1] if k + 1 < len(order) else None
        t = book.targets[here]
        if following is not None and book.targets[following][: len(t)] == t:
            covered.append(here)
            continue
        # Everything that waits and is a prefix of this survivor starts where it does.
        for i in covered:
            starts[i] = len(symbols)
        covered = []
        starts[here] = len(symbols)
        symbols += t
    return _made("packed", book, starts, symbols, WORD * (1 << book.b if len(book.targets) + book.first_target == 1 << book.b else len(book)) + WORD * len(symbols))


def superstring(targets: list[tuple[int, ...]]) -> list[int]:
    """Greedy: the pair with the longest overlap is joined first. Works from the
    longest possible overlap down, with one hash join of suffixes and prefixes for
    each length, after dropping targets inside other ones."""
    inside: set[tuple[int, ...]] = set()
    for t in set(targets):
        for a in range(len(t)):
            for e in range(a + 1, len(t) + 1):
                if e - a < len(t):
                    inside.add(t[a:e])
    words = sorted(set(targets) - inside)
    n = len(words)
    after: list[int | None] = [None] * n
    before: list[int | None] = [None] * n
    shared = [0] * n
    end = list(range(n))  # of a chain's first word, its last; and back
    for k in range(max(map(len, words), default=1) - 1, 0, -1):
        heads: dict[tuple[int, ...], list[int]] = defaultdict(list)
        for j in range(n - 1, -1, -1):
            if before[j] is None and len(words[j]) > k:
                heads[words[j][:k]].append(j)
        for i in reversed(range(n)):
            if after[i] is not None or len(words[i]) <= k:
                continue
            waiting = heads.get(words[i][-k:])
            if not waiting:
                continue
            pick = next((x for x in range(len(waiting) - 1, -1, -1) if waiting[x] != end[i]), None)
            if pick is None:
                continue
            j = waiting.pop(pick)
            after[i], before[j], shared[j] = j, i, k
            first, last = end[i], end[j]
            end[first], end[last] = last, first
    out: list[int] = []
    for i in range(n):
        if before[i] is None:
            j: int | None = i
            while j is not None:
                out += words[j][shared[j] if before[j] is not None else 0 :]
                j = after[j]
    return out


def _places(targets, symbols: list[int]) -> list[int]:
    """First place of each target in a superstring."""
    known: dict[tuple[int, ...], int] = {}
    for m in {len(t) for t in targets}:
        for a in range(len(symbols) - m, -1, -1):
            known[tuple(symbols[a : a + m])] = a
    return [known[t] for t in targets]


def overlapped(book: Book) -> Layout:
    symbols = superstring(book.targets)
    return _made("overlapped", book, _places(book.targets, symbols), symbols, WORD * len(book) + WORD * len(symbols))


def overlapped_shared(books: dict[int, Book]) -> tuple[dict[int, Layout], int]:
    """One symbol array for the targets of all books, a start array each. Also the total bytes."""
    symbols = superstring(sorted({t for b in books.values() for t in b.targets}))
    out = {s: _made("overlapped", b, _places(b.targets, symbols), symbols, WORD * len(b)) for s, b in books.items()}
    return out, sum(x.nbytes for x in out.values()) + WORD * len(symbols)


def per_context(books: dict[int, Book], kind: str) -> dict[int, Layout]:
    make = {"rectangular": lambda b: rectangular(b, False), "packed": packed, "overlapped": overlapped}[kind]
    return {s: make(b) for s, b in books.items()}


def packed_strings(codebook: DataFrame) -> DataFrame:
    """The surviving targets of a packed dictionary and their offsets, by window
    functions: stream, context, target, start."""
    rows = codebook.where("kind = 'target'")
    w = Window.partitionBy("stream", "context").orderBy("target")
    follows = F.lead("target").over(w)
    rows = rows.withColumn("follows", follows).where(F.col("follows").isNull() | (F.slice("follows", 1, F.col("len")) != F.col("target")))
    start = F.coalesce(F.sum("len").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.select("stream", "context", "target", start.alias("start"))
