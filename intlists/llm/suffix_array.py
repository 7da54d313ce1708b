"""Suffix-array dedup: bytes of 400-byte strings that start anywhere else too.

Blocks of windows are named by content-chosen anchors (see repeats.py; here the
smallest hashed 16-gram of a window). Where the blocks of a name differ, their
contexts are laid side by side and sorted in two stages: only suffixes smaller
than their successors are sorted directly; the others follow by scanning the
buckets of first bytes in ascending order and placing each suffix's predecessor.
Common prefixes of neighbours in that order then tell which windows repeat.

Null and empty texts, and texts shorter than a window, keep everything. Texts
are taken whole, in UTF-8; rows that repeat repeat each other's bytes; rows of one
doc_id with different texts are documents of their own; rows without a doc_id are
kept whole and match nothing. A name whose contexts all have one hash (core and
context: 64 bits each, of different bases) counts as one context; names of more
than HOT different contexts are decided by two 64-bit hashes of each window. An empty table gives an empty result; only
the id and text columns are read, so further columns can't clash.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import POWERS_A, POWERS_B, documents, mix64, range_hashes
from intlists.llm.repeats import HOT, Kind, merged, slices, with_ranges

SIZE, GRAM, STEP = 400, 16, 128
#: A random number for each byte value, so that prefix sums hash more than a plain polynomial.
_NOISE = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of values[x : x + width] for each x up to len - width."""
    n = len(values)
    if n < width:
        return values[:0]
    full = -(-n // width) * width
    padded = np.full(full, np.iinfo(values.dtype).max, values.dtype)
    padded[:n] = values
    grid = padded.reshape(-1, width)
    left = np.minimum.accumulate(grid, 1).ravel()
    right = np.minimum.accumulate(grid[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(right[: n - width + 1], left[width - 1 : n])


def blocks(data: np.ndarray, offs: np.ndarray, size: int = SIZE):
    gram, step = min(GRAM, size), max(1, min(STEP, size // 3))
    n = len(data)
    none = np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    if n < size:
        return none
    values = _NOISE[data]
    up, down = POWERS_A.get(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(values * up[:n], out=total[1:])
    up2, down2 = POWERS_B.get(n + 1)
    second = np.zeros(n + 1, np.uint64)
    np.cumsum(values * up2[:n], out=second[1:])
    grams = (total[gram:] - total[: n - gram + 1]) * down[: n - gram + 1]
    grams ^= grams >> np.uint64(32)
    grams *= np.uint64(0xD6E8FEB86659FD93)
    low = sliding_min((grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=np.uint64), size - gram + 1)
    anchor = (low & np.uint64(0xFFFFFFFF)).astype(np.int64)
    x = np.arange(len(anchor))
    part = (anchor - x) // step
    # Windows must lie in one text; a block ends where the text, the anchor or the part does.
    long = np.flatnonzero(np.diff(offs) >= size)
    edges = np.zeros(len(anchor) + 1, np.int64)
    np.add.at(edges, offs[long], 1)
    np.add.at(edges, offs[long + 1] - size + 1, -1)
    inside = np.cumsum(edges[:-1]) > 0
    fresh = np.ones(len(anchor) + 1, bool)
    fresh[1:-1] = (anchor[1:] != anchor[:-1]) | (part[1:] != part[:-1]) | ~inside[:-1]
    fresh[offs[offs < len(fresh)]] = True
    starts = np.flatnonzero(inside & fresh[:-1])
    ends = np.flatnonzero(inside & (fresh[1:] | ~np.append(inside[1:], False)))
    a, p, first, n_win = anchor[starts], part[starts], starts, ends - starts + 1
    core = a - p * step
    key = mix64(_ranges(total, down, core, core - step + 1 + size) + p.astype(np.uint64))
    ctx = mix64(_ranges(second, down2, first, first + n_win - 1 + size) + ((a - first).astype(np.uint64) << np.uint64(20)) + n_win.astype(np.uint64))
    doc = np.searchsorted(offs, first, "right") - 1
    return key, ctx, doc, first - offs[doc], n_win


def _ranges(total, down, start, end):
    return mix64((total[end] - total[start]) * down[start])


def contents(raw: bytes, places, size: int = SIZE) -> list[bytes]:
    return [raw[a : a + n - 1 + size] for a, n in places]


def window_hashes(raw: bytes, places, size: int = SIZE):
    values = _NOISE[np.frombuffer(raw, np.uint8)]
    x = np.concatenate([np.arange(a, a + n) for a, n in places])
    return range_hashes(values, x, x + size, POWERS_A), range_hashes(values, x, x + size, POWERS_B)


def _words_at(text: np.ndarray) -> np.ndarray:
    """The 8 bytes at each place as a big-endian number; text is padded with 8 zeros."""
    return np.ndarray((len(text) - 7,), ">u8", text.data, 0, (1,))


def direct_sort(text: np.ndarray, raw: bytes, places: np.ndarray, depth: int) -> np.ndarray:
    """Places in the order of the `depth` bytes that start there: three rounds of
    8 bytes at once, then what is still equal by its remaining bytes."""
    eight = _words_at(text)
    group = np.zeros(len(places), np.int64)
    tied = np.arange(len(places))
    out = places.copy()
    for at in range(0, min(depth, 24), 8):
        own = out[tied]
        key = eight[np.minimum(own + at, len(eight) - 1)].astype(np.uint64)
        order = np.lexsort((key, group[tied]))
        out[tied] = own[order]
        key, g = key[order], group[tied]
        fresh = np.concatenate([[True], (g[1:] != g[:-1]) | (key[1:] != key[:-1])])
        ids = np.flatnonzero(fresh)
        group[tied] = tied[ids][np.cumsum(fresh) - 1]
        many = np.diff(np.concatenate([ids, [len(tied)]])) > 1
        tied = tied[np.repeat(many, np.diff(np.concatenate([ids, [len(tied)]])))]
        if not len(tied):
            return out
    g = group[tied]
    cuts = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1], [True]]))
    listed, at = out[tied].tolist(), tied[cuts[:-1]]
    for a, b, to in zip(cuts[:-1].tolist(), cuts[1:].tolist(), at.tolist(), strict=True):
        own = listed[a:b]
        own.sort(key=lambda i: raw[i + 24 : i + depth])
        out[to : to + b - a] = own
    return out


def two_stage_order(text: np.ndarray, wanted: np.ndarray, depth: int) -> np.ndarray:
    """Wanted places of `text` in the order of the depth bytes that start there.

    text: bytes of at least 1, each stretch closed by a 0, padded with 8 zeros.
    wanted: a mask of stretches, each ending in a place smaller than its successor
    or in front of a 0.
    """
    n = len(text) - 8
    t = text[:n]
    # Smaller than the successor: by the first byte that differs from the run at hand.
    edge = np.flatnonzero(np.concatenate([t[1:] != t[:-1], [True]]))
    after = np.concatenate([t[1:], [0]])[edge]
    smaller = np.repeat(after > t[edge], np.diff(np.concatenate([[-1], edge])))
    raw = text.tobytes()
    direct = direct_sort(text, raw, np.flatnonzero(wanted & smaller & (t > 0)), depth)
    heads = t[direct]
    cut = np.searchsorted(heads, np.arange(257))
    induced = wanted & ~smaller & (t > 0)
    # waiting[c]: places that begin with c, larger than their successors, in order.
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]

    def place(found: np.ndarray, c: int) -> np.ndarray:
        """Hands the predecessors of sorted places to their buckets; returns those of bucket c itself."""
        before = found[found > 0] - 1
        before = before[induced[before]]
        byte = t[before]
        order = np.argsort(byte, kind="stable")
        before, byte = before[order], byte[order]
        cuts = np.append(np.flatnonzero(np.concatenate([[True], byte[1:] != byte[:-1]])), len(byte)) if len(byte) else [0]
        own = before[:0]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if byte[a] == c:
                own = before[a:b]
            else:
                waiting[byte[a]].append(before[a:b])
        return own

    out = []
    place(np.flatnonzero(t == 0), 0)
    for c in range(1, 256):
        part = np.concatenate(waiting[c]) if waiting[c] else direct[:0]
        waiting[c] = []
        while len(part):  # a run of c is entered from its end, one step a round
            out.append(part)
            part = place(part, c)
        part = direct[cut[c] : cut[c + 1]]
        if len(part):
            out.append(part)
            place(part, c)
    return np.concatenate(out) if out else direct[:0]


def resolve(groups, size: int = SIZE):
    """Windows of each context that occur at least twice within its group."""
    found: list[list] = []
    parts, lengths, first = [], [], []
    at = 0
    flat = [x for g in groups for x in g]
    group_of = np.repeat(np.arange(len(groups)), [len(g) for g in groups])
    for content, *_ in flat:
        parts += [content, b"\xff"]
        first.append(at)
        lengths.append(len(content))
        at += len(content) + 1
    raw = np.frombuffer(b"".join(parts), np.uint8)
    text = np.zeros(len(raw) + 8, np.uint8)
    text[: len(raw)] = raw + np.uint8(1)  # UTF-8 has no 255, which becomes the closing 0
    first, lengths = np.array(first), np.array(lengths)
    count = np.array([x[1] for x in flat])
    weight = np.array([x[4] for x in flat])
    # Windows, and the places behind them up to one that is smaller than its successor or the end.
    n = len(raw)
    t = text[:n].astype(np.int16)
    rising = np.flatnonzero(np.concatenate([t[1:] > t[:-1], [False]]) & (t > 0))
    stop = first + count - 1
    nxt = np.searchsorted(rising, stop)
    limit = first + lengths - 1
    stop = np.minimum(np.where(nxt < len(rising), rising[np.minimum(nxt, len(rising) - 1)] if len(rising) else limit, limit), limit)
    wanted = np.zeros(n + 1, np.int32)
    np.add.at(wanted, first, 1)
    np.add.at(wanted, stop + 1, -1)
    wanted = np.cumsum(wanted)[:n] > 0
    order = two_stage_order(text, wanted, size)
    owner = np.searchsorted(first, order, "right") - 1
    keep = order - first[owner] < count[owner]
    order, owner = order[keep], owner[keep]
    hashes = range_hashes(_NOISE[text[:n]], order, order + size, POWERS_A)
    # Neighbours in the order with a common prefix of `size`. Equal windows of
    # different groups can't be (they would have one key), but may interleave, so compare per group.
    by = np.lexsort((np.arange(len(order)), group_of[owner]))
    p, o, h = order[by], owner[by], hashes[by]
    same = (h[1:] == h[:-1]) & (group_of[o[1:]] == group_of[o[:-1]])
    same &= _confirmed(text.tobytes(), p[:-1], p[1:], same, size)
    hit = np.zeros(n + 1, bool)
    hit[p[1:][same]] = hit[p[:-1][same]] = True
    for i in range(len(flat)):
        if weight[i] > 1:
            found.append([(0, int(count[i]), None)])
            continue
        m = np.flatnonzero(np.diff(np.concatenate([[0], hit[first[i] : first[i] + count[i]].astype(np.int8), [0]])))
        found.append([(int(a), int(b), None) for a, b in m.reshape(-1, 2)])
    return found


def _confirmed(raw: bytes, left: np.ndarray, right: np.ndarray, same: np.ndarray, size: int) -> np.ndarray:
    """Compares the bytes of neighbours of equal hash; stretches of parallel places at once."""
    out = np.zeros(len(same), bool)
    at = np.flatnonzero(same)
    if not len(at):
        return out
    at = at[np.argsort(right[at], kind="stable")]
    a, b = left[at], right[at]
    cuts = np.flatnonzero(np.concatenate([[True], (b[1:] != b[:-1] + 1) | (a[1:] != a[:-1] + 1), [True]]))
    for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        long = int(b[j - 1] - b[i]) + size
        if raw[a[i] : a[i] + long] == raw[b[i] : b[i] + long]:
            out[at[i:j]] = True
        else:
            for k in range(i, j):
                out[at[k]] = raw[a[k] : a[k] + size] == raw[b[k] : b[k] + size]
    return out


KIND = Kind(blocks, contents, window_hashes, resolve, by_document=False)


def remove(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SIZE, hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (bytes) of every document."""
    kind = KIND
    if size != SIZE:
        kind = Kind(lambda d, o: blocks(d, o, size), lambda r, p: contents(r, p, size), lambda r, p: window_hashes(r, p, size), lambda g: resolve(g, size), False)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))

    def run(batches):
        for batch in slices(batches):
            out = [[], [], [], []]
            for text, ranges in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                raw = text.encode()
                spans = merged([(r["a"], r["b"]) for r in ranges or ()], size, len(raw))
                edges = [0, *(x for s in spans for x in s), len(raw)]
                out[0].append(len(raw))
                out[1].append(sum(b - a for a, b in spans))
                out[2].append(len(spans))
                out[3].append(b"".join(raw[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in out[:3]), pa.array(out[3], pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    return with_ranges(docs, kind, hot).mapInArrow(run, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept binary")


def op5_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove(documents(spark, sf_dir))
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


QUERIES = {"op5_suffix_array_dedup": op5_suffix_array_dedup}
ORACLE_SQL = {
    "op5_suffix_array_dedup": f"""
with h as (select row_number() over () r, doc_id, encode(coalesce(text, '')) x from documents),
wins as (select r, i, md5(x[i + 1:i + {SIZE}]) k from (select r, x, unnest(range(0, octet_length(x) - {SIZE - 1})) i from h)),
again as (select r, i from (select r, i, count(*) over (partition by k) c from wins) where c > 1),
fresh as (select r, i, case when i <= lag(i) over (partition by r order by i) + {SIZE} then 0 else 1 end f from again),
runs as (select r, min(i) a, max(i) + {SIZE} b from (select r, i, sum(f) over (partition by r order by i) run from fresh) group by r, run),
kept as (select r, a, b, hex(x[coalesce(lag(b) over w, 0) + 1:a]) piece, case when lead(a) over w is null then hex(x[b + 1:octet_length(x)]) else '' end rest
  from runs join h using (r) window w as (partition by r order by a)),
gone as (select r, sum(b - a)::bigint n, count(*) spans, string_agg(piece || rest, '' order by a) x from kept group by r)
select doc_id, octet_length(h.x)::bigint n_bytes, coalesce(n, 0)::bigint n_removed, coalesce(spans, 0)::bigint n_spans,
  sha256(coalesce(unhex(gone.x), h.x)) kept_sha256 from h left join gone using (r)"""
}
