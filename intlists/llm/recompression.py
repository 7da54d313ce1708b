"""Substring dedup by recompression: words of 50-word windows that occur earlier.

The words of a text are compressed in ROUNDS rounds. A round first names runs of
equal symbols, then pairs: a hash of its name puts each symbol on the left or the
right side, and a left symbol followed by a right one becomes a pair. Names are
hashes of what they stand for, so all tasks give equal strings equal names
without talking to each other; symbols grow up to CAPS words. Every symbol
carries the stretch of words that its existence depended on. A symbol whose
stretch lies inside a window is there in every equal window, at the same place:
the window's anchor is the one of these with the smallest name, and shared
anchors reveal repeats. Windows without such a symbol (long runs) take the word
with the smallest hash. How anchors become exact results is in repeats.py; what
is shared is verified by two independent 64-bit hashes of whole windows.

A window counts as removed if its words also start in a document of smaller
doc_id. Null texts have no words. Texts are taken whole; rows of one doc_id, equal
or not, don't remove each other's words; rows without a doc_id are kept whole and
match nothing. An empty table gives an empty result; only the id and text columns
are read, and further columns come back with `own_` in front, so they can't clash.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import POWERS_A, POWERS_B, documents, mix64, quoted, range_hashes, word_hashes, words_of
from intlists.llm.repeats import HOT, Kind, merged, slices, with_ranges
from intlists.llm.suffix_array import sliding_min

SIZE, CAPS = 50, (4, 8, 16)
_WORDS = re.compile(rb"[^\x20\x09-\x0D]+").findall
_U = np.uint64


def sequence(data: np.ndarray, offs: np.ndarray):
    """Word hashes of a run of texts with a unique mark before each text and at
    the end; the place of each text's first word; words of each text."""
    starts, ends, first = words_of(data, offs)
    hashes = word_hashes(data, starts, ends)
    counts = np.diff(first)
    doc = np.repeat(np.arange(len(counts)), counts)
    out = np.empty(len(hashes) + len(counts) + 1, _U)
    begin = first[:-1] + np.arange(len(counts)) + 1
    marks = np.append(begin - 1, len(out) - 1)
    out[np.arange(len(hashes)) + doc + 1] = hashes
    out[marks] = mix64(marks.astype(_U) + _U(0x5851F42D4C957F2D))
    return out, begin, counts


def recompress(words: np.ndarray, caps=CAPS):
    """Symbols after all rounds: name, first word, end, and the stretch [lo, hi) they depend on."""
    name, start = words.copy(), np.arange(len(words))
    end, lo, hi = start + 1, start.copy(), start + 1
    for k, cap in enumerate(caps):
        # Runs of equal symbols become one symbol, unless longer than the cap.
        cut = np.flatnonzero(np.concatenate([[True], name[1:] != name[:-1]]))
        last = np.append(cut[1:], len(name)) - 1
        size = last - cut + 1
        left = np.minimum(lo[np.maximum(cut - 1, 0)], np.minimum.reduceat(lo, cut))
        right = np.maximum(hi[np.minimum(last + 1, len(name) - 1)], np.maximum.reduceat(hi, cut))
        whole = (size == 1) | (end[last] - start[cut] <= cap)
        named = np.where(size > 1, mix64(name[cut] + size.astype(_U) * _U(0x9E3779B97F4A7C15)), name[cut])
        keep = np.repeat(whole, size)
        head = np.zeros(len(name), bool)
        head[cut] = True
        run = np.repeat(np.arange(len(cut)), size)
        pick = np.flatnonzero(head | ~keep)
        own = run[pick]
        name = np.where(keep[pick], named[own], name[pick])
        start, end = start[pick], np.where(keep[pick], end[last[own]], end[pick])
        lo, hi = left[own], right[own]
        # Pairs of a left and a right symbol.
        side = (mix64(name + _U(k + 1)) & _U(1)).astype(bool)
        pair = np.zeros(len(name), bool)
        pair[:-1] = side[:-1] & ~side[1:] & (end[1:] - start[:-1] <= cap)
        second = np.concatenate([[False], pair[:-1]])
        left = np.minimum(lo, np.concatenate([lo[:1], lo[:-1]]))
        right = np.maximum(hi, np.concatenate([hi[1:], hi[-1:]]))
        head = np.flatnonzero(~second)
        tail = head + pair[head]
        name = np.where(pair[head], mix64(name[head] * _U(0xD6E8FEB86659FD93) + name[tail]), name[head])
        start, end, lo, hi = start[head], end[tail], left[head], right[tail]
    return name, start, end, lo, hi


def _cover(best: np.ndarray, first: np.ndarray, last: np.ndarray, value: np.ndarray) -> None:
    """best[x] = min(best[x], value) for first <= x <= last, for all at once."""
    n = np.maximum(last - first + 1, 0)
    x = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
    np.minimum.at(best, x, np.repeat(value, n))


def blocks(data: np.ndarray, offs: np.ndarray, size: int = SIZE, caps=CAPS):
    words, begin, counts = sequence(data, offs)
    n = len(words) - size + 1
    zero = np.zeros(0, np.int64)
    long = np.flatnonzero(counts >= size)
    if n <= 0 or not len(long):
        return zero.view(_U), zero.view(_U), zero, zero, zero
    edges = np.zeros(n + 1, np.int64)
    np.add.at(edges, begin[long], 1)
    np.add.at(edges, begin[long] + counts[long] - size + 1, -1)
    inside = np.cumsum(edges[:-1]) > 0

    name, _, _, lo, hi = recompress(words, caps)
    rank = mix64(name + _U(0xA0761D6478BD642F)) >> _U(32)
    first, last = np.maximum(hi - size, 0), np.minimum(lo, n - 1)
    value = (rank << _U(32)) | np.arange(len(name), dtype=_U)
    top = np.iinfo(np.uint64).max
    best = np.full(n, top, _U)
    usable = first <= last
    low = usable & (rank < _U(1 << 30))
    _cover(best, first[low], last[low], value[low])
    open_ = np.concatenate([[0], np.cumsum(inside & (best == top))])
    rest = np.flatnonzero(usable & ~low)
    rest = rest[open_[last[rest] + 1] > open_[first[rest]]]
    _cover(best, first[rest], last[rest], value[rest])

    x = np.arange(n)
    bare = best == top
    place = lo[np.where(bare, 0, best & _U(0xFFFFFFFF)).astype(np.int64)]
    if (inside & bare).any():  # the smallest word
        small = sliding_min((mix64(words) & _U(0xFFFFFFFF00000000)) | np.arange(len(words), dtype=_U), size)
        place = np.where(bare, (small & _U(0xFFFFFFFF)).astype(np.int64), place)
    step = max(1, size // 3)
    part = (place - x) // step * 2 + bare
    fresh = np.ones(n + 1, bool)
    fresh[1:-1] = (place[1:] != place[:-1]) | (part[1:] != part[:-1]) | ~inside[:-1]
    starts = np.flatnonzero(inside & fresh[:-1])
    ends = np.flatnonzero(inside & (fresh[1:] | ~np.append(inside[1:], False)))
    a, p, many = place[starts], part[starts], ends - starts + 1
    core = a - (p >> 1) * step
    key = mix64(range_hashes(words, core, core - step + 1 + size, POWERS_A) + p.astype(_U) * _U(0x9E3779B97F4A7C15))
    ctx = range_hashes(words, starts, starts + many - 1 + size, POWERS_B)
    ctx = mix64(ctx + ((a - starts).astype(_U) << _U(20)) + many.astype(_U))
    doc = np.searchsorted(begin, starts, "right") - 1
    return key, ctx, doc, starts - begin[doc], many


def contents(raw: bytes, places, size: int = SIZE) -> list[bytes]:
    words = _WORDS(raw)
    return [b" ".join(words[a : a + n - 1 + size]) for a, n in places]


def _two_hashes(data: np.ndarray, offs: np.ndarray, first_window: np.ndarray, n_windows: np.ndarray, size: int):
    """For windows first .. first + n - 1 of each text: two hashes, one after the other."""
    starts, ends, first = words_of(data, offs)
    shift = np.cumsum(n_windows) - n_windows
    x = np.arange(n_windows.sum()) + np.repeat(first[:-1] + first_window - shift, n_windows)
    a, b = word_hashes(data, starts, ends, POWERS_A), word_hashes(data, starts, ends, POWERS_B)
    return range_hashes(a, x, x + size, POWERS_A), range_hashes(b, x, x + size, POWERS_B)


def window_hashes(raw: bytes, places, size: int = SIZE):
    parts = contents(raw, places, size)
    return _joined_hashes(parts, np.array([n for _, n in places]), size)


def _joined_hashes(parts: list[bytes], n_windows: np.ndarray, size: int):
    data = np.frombuffer(b"".join(parts), np.uint8)
    offs = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    return _two_hashes(data, offs, np.zeros(len(parts), np.int64), n_windows, size)


def resolve(groups, size: int = SIZE):
    """For each context, stretches of windows with the least document that has them in the group."""
    flat = [x for g in groups for x in g]
    group = np.repeat(np.arange(len(groups)), [len(g) for g in groups])
    n = np.array([x[1] for x in flat])
    h1, h2 = _joined_hashes([x[0] for x in flat], n, size)
    owner = np.repeat(np.arange(len(flat)), n)
    doc = np.array([x[2] for x in flat])[owner]
    g = group[owner]
    order = np.lexsort((doc, h2, h1, g))
    fresh = np.ones(len(order), bool)
    a, b, c = h1[order], h2[order], g[order]
    fresh[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1]) | (c[1:] != c[:-1])
    least = np.empty(len(order), np.int64)
    least[order] = doc[order][np.flatnonzero(fresh)][np.cumsum(fresh) - 1]
    useful = least < np.array([x[3] for x in flat])[owner]
    cut = np.ones(len(owner), bool)
    cut[1:] = (owner[1:] != owner[:-1]) | (least[1:] != least[:-1]) | (useful[1:] != useful[:-1])
    at = np.flatnonzero(cut)
    begin = np.cumsum(n) - n
    found: list[list] = [[] for _ in flat]
    for i, j in zip(at.tolist(), [*at[1:].tolist(), len(owner)], strict=True):
        if useful[i]:
            o = int(owner[i])
            found[o].append((i - int(begin[o]), j - int(begin[o]), int(least[i])))
    return found


KIND = Kind(blocks, contents, window_hashes, resolve, by_document=True)


def remove(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SIZE, hot: int = HOT, columns: tuple[str, ...] = (), verbatim: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept (the other words, joined by one space; with
    `verbatim`, texts that lose nothing as they are) of every document, and
    further `columns` c as own_c."""
    kind = KIND
    if size != SIZE:
        caps = tuple(c for c in CAPS if c < size)
        kind = Kind(lambda d, o: blocks(d, o, size, caps), lambda r, p: contents(r, p, size), lambda r, p: window_hashes(r, p, size), lambda g: resolve(g, size), True)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), *(F.col(quoted(c)).alias(f"own_{i}") for i, c in enumerate(columns)))

    def run(batches):
        for batch in slices(batches):
            out = [[], [], []]
            for text, ranges in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                words = _WORDS(text.encode())
                spans = merged([(r["a"], r["b"]) for r in ranges or ()], size, len(words))
                edges = [0, *(x for s in spans for x in s), len(words)]
                kept = [w for a, b in zip(edges[::2], edges[1::2], strict=True) for w in words[a:b]]
                out[0].append(len(words))
                out[1].append(len(words) - len(kept))
                out[2].append(text if verbatim and not spans else b" ".join(kept).decode())
            arrays = [batch.column(0), *(pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int64(), pa.string()), strict=True)), *batch.columns[3:]]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_words", "n_removed", "kept", *(f"own_{c}" for c in columns)])

    found = with_ranges(rows, kind, hot).select("doc_id", "text", "ranges", *(f"own_{i}" for i in range(len(columns))))
    kinds = dict(docs.dtypes)
    return found.mapInArrow(run, "doc_id bigint, n_words bigint, n_removed bigint, kept string" + "".join(f", {quoted('own_' + c)} {kinds[c]}" for c in columns))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove(documents(spark, sf_dir)).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def removal_sql(source: str) -> str:
    """CTE bodies: ws (doc_id, j, word, gone) of the documents in `source`."""
    return f"""
ws0 as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') w from {source}),
wins as (select doc_id, i, array_to_string(w[i:i + {SIZE - 1}], ' ') k from (select doc_id, w, unnest(range(1, len(w) - {SIZE - 2})) i from ws0)),
seen as (select doc_id, i, doc_id > min(doc_id) over (partition by k) again from wins),
ws as (select x.doc_id, x.j, x.word, coalesce(x.j - max(case when again then i end) over (partition by x.doc_id order by x.j) < {SIZE}, false) gone
  from (select doc_id, unnest(w) word, unnest(range(1, len(w) + 1)) j from ws0) x left join seen on seen.doc_id = x.doc_id and seen.i = x.j)"""


QUERIES = {"op6_substring_dedup": op6_substring_dedup}
ORACLE_SQL = {
    "op6_substring_dedup": f"""
with {removal_sql("documents")},
agg as (select doc_id, count(*) n, count(*) filter (gone) r, coalesce(string_agg(word, ' ' order by j) filter (not gone), '') t from ws group by doc_id)
select d.doc_id, coalesce(n, 0)::bigint n_words, coalesce(r, 0)::bigint n_removed, sha256(coalesce(t, '')) kept_sha256
from documents d left join agg on agg.doc_id = d.doc_id"""
}
