"""Best-fit packing of token sequences, certified by lower bounds.

A text becomes its token ids and one end id. Longer ones than a sequence are
cut into full pieces, the first of them possibly shorter; full pieces are
sequences of their own. The rest are packed:

1. Pieces are dealt to partitions; a partition is described by its histogram
   (pieces of each length), at most `capacity` numbers whatever it holds.
2. Best-fit decreasing runs on the histogram: equal bins stay grouped, so the
   work depends on the number of lengths, not of pieces. Dual-feasible functions
   give a lower bound on the bins; a partition that meets it is certified.
3. A partition with a gap keeps its full bins and releases the rest into a pool
   that it shares with its neighbours; the pool runs again, certified or
   released in turn, until one pool is left.
4. Pieces find their place by rank among those of their partition and length.

Only histograms leave the pieces' partitions before step 4, so no task ever
holds more than `capacity` numbers for a group, however hot a length is.

Null and empty texts consist of the end id alone. Repeated rows are packed
once each. An empty table gives an empty result. Only the id and text columns
are read, so further columns can't clash.
"""

from __future__ import annotations

import json
import math
import zlib
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.llm.common import documents, materialise

CAPACITY, END_ID = 1024, 2
#: Pieces that a partition starts with, on average, and partitions that share a pool.
PER_PARTITION, POOL = 20_000, 8


@lru_cache(maxsize=2)
def _tokenizer(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark already runs a worker a core
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.encode_special_tokens = True
    return t


def _bytes_of() -> dict[str, int]:
    """The characters that byte-level vocabularies write for the 256 bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


@lru_cache(maxsize=2)
def encoder(path: str, pattern: str):
    """A function from a text to its ids (uint32) under the tokenizers file `path`.

    If the file's merges, in order, make ids in ascending order (checked here),
    merging by lowest id is the same as merging by the list, and tiktoken does it
    several times faster; other files are encoded by the tokenizers library."""
    import tiktoken

    from intlists.llm.bpe import SPLIT_CHARS, safe_pieces

    tokenizer = _tokenizer(path)
    with open(path, encoding="utf-8") as f:
        model = json.load(f)["model"]
    vocab, back = model["vocab"], _bytes_of()
    made = [vocab.get("".join(m.split(" ") if isinstance(m, str) else m)) for m in model["merges"]]
    single = [vocab.get(c) for c in back]
    ordered = None not in made and None not in single and made == sorted(set(made)) and max(single) < made[0]
    if not ordered or model.get("byte_fallback") or model.get("continuing_subword_prefix") or model.get("end_of_word_suffix"):
        return lambda text: np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4")
    known = set(made) | set(single)
    ranks = {bytes(map(back.__getitem__, t)): i for t, i in vocab.items() if i in known}
    fast = tiktoken.Encoding("from-file", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_to_numpy

    def encode(text: str) -> np.ndarray:
        if len(text) <= SPLIT_CHARS:
            return fast(text, disallowed_special=()).astype("<u4", copy=False)
        return np.concatenate([fast(t, disallowed_special=()) for t in safe_pieces(text)]).astype("<u4", copy=False)

    return encode


def cut(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids: full ones, the first may be shorter."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity or capacity
    return [(0, first), *((i, capacity) for i in range(first, n, capacity))]


def pieces(docs: DataFrame, path: str, pattern: str, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece of every document."""

    def run(batches):
        encode, end = encoder(path, pattern), np.array([end_id], "<u4").tobytes()
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                raw = encode(text.as_py() or "").tobytes() + end
                for k, (start, length) in enumerate(cut(len(raw) // 4, capacity)):
                    for column, v in zip(out, (key, k, start, length, zlib.crc32(raw[4 * start : 4 * (start + length)])), strict=True):
                        column.append(v)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint")


def lower_bound(sizes: np.ndarray, counts: np.ndarray, capacity: int = CAPACITY) -> int:
    """The best of three families of dual-feasible functions, in whole numbers."""
    sizes, counts = np.asarray(sizes, np.int64), np.asarray(counts, np.int64)
    if not len(sizes):
        return 0
    best = -(-int((sizes * counts).sum()) // capacity)
    for e in range(1, capacity // 2 + 1):  # large ones fill a bin, small ones count nothing
        v = np.where(sizes > capacity - e, capacity, np.where(sizes >= e, sizes, 0))
        best = max(best, -(-int((v * counts).sum()) // capacity))
    for k in range(1, 33):  # rounding down to k-ths, but exact (k + 1)-ths stay
        up = (k + 1) * sizes
        v = np.where(up % capacity == 0, sizes * k, up // capacity * capacity)
        best = max(best, -(-int((v * counts).sum()) // (k * capacity)))
    return best


def best_fit_decreasing(sizes, counts, capacity: int = CAPACITY) -> list[tuple[int, list[tuple[int, int, int]]]]:
    """Groups of equal bins: (bins, [(size, pieces of it, offset of the first), ...])."""
    by_gap: dict[int, list[tuple[int, list]]] = {}
    for size, left in sorted(zip(map(int, sizes), map(int, counts), strict=True), reverse=True):
        while left:
            gap = min((g for g in by_gap if g >= size), default=None)
            if gap is None:
                gap, bins, pattern = capacity, -(-left // (capacity // size)), []
            else:
                groups = by_gap[gap]
                bins, pattern = groups.pop()
                if not groups:
                    del by_gap[gap]
            each = gap // size
            whole = min(bins, left // each)
            rest = min(left - whole * each, each - 1) if whole < bins else 0
            for n, k in ((whole, each), (int(rest > 0), rest), (bins - whole - (rest > 0), 0)):
                if n > 0:
                    new = pattern + [(size, k, capacity - gap)] * (k > 0)
                    by_gap.setdefault(gap - k * size, []).append((n, new))
            left -= whole * each + rest
    return [g for gap in sorted(by_gap) for g in by_gap[gap]]


_RUN_SCHEMA = "grp bigint, size bigint, first bigint, n bigint, per_seq bigint, seq bigint, offset bigint, kept bigint"


def _solve(last: bool, capacity: int):
    def run(key, rows: pd.DataFrame) -> pd.DataFrame:
        sizes, counts = rows["size"].to_numpy(), rows["n"].to_numpy()
        groups = best_fit_decreasing(sizes, counts, capacity)
        if not last and sum(n for n, _ in groups) > lower_bound(sizes, counts, capacity):
            groups = [(n, p) for n, p in groups if sum(s * k for s, k, _ in p) == capacity]
        used: dict[int, int] = dict.fromkeys(map(int, sizes), 0)
        out, seq = [], 0
        for bins, pattern in groups:
            for size, k, offset in pattern:
                out.append((key[0], size, used[size], bins * k, k, seq, offset))
                used[size] += bins * k
            seq += bins
        got = {x[1] for x in out}
        out += [(key[0], s, 0, 0, 1, 0, 0) for s in used if s not in got]
        return pd.DataFrame([(*x, used[x[1]]) for x in out], columns=[c.split()[0] for c in _RUN_SCHEMA.split(", ")])

    return run


def pack(found: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Adds sequence_id and offset to rows with a length of at most `capacity`."""
    found = materialise(found.withColumn("uid", F.monotonically_increasing_id()))
    small = found.where(F.col("length") < capacity)
    n = small.count()
    parts = max(1, math.ceil(n / PER_PARTITION))
    small = small.withColumn("part", F.pmod(F.xxhash64("uid"), F.lit(parts)))
    # Where the pieces [r0, r0 + n) of a partition and length stand in their group of this round: from g0 on.
    spans = small.groupBy("part", F.col("length").alias("size")).agg(F.count("*").alias("n"))
    spans = materialise(spans.select("part", "size", F.lit(0).cast("long").alias("r0"), "n", F.col("part").alias("grp"), F.lit(0).cast("long").alias("g0")))
    placed, groups, level = [], parts, 0
    while True:
        last = groups == 1
        hist = spans.groupBy("grp", "size").agg(F.sum("n").alias("n"))
        runs = materialise(hist.groupBy("grp").applyInPandas(_solve(last, capacity), _RUN_SCHEMA))
        # The parts of runs that a span covers.
        both = spans.withColumnRenamed("n", "m").join(runs, ["grp", "size"])
        lo, hi = F.greatest("g0", "first"), F.least(F.col("g0") + F.col("m"), F.col("first") + F.col("n"))
        placed.append(both.where(hi > lo).select(
            "part", "size", (F.col("r0") + lo - F.col("g0")).alias("r0"), (hi - lo).alias("n"), (lo - F.col("first")).alias("skip"), "per_seq", "offset",
            (F.lit(level << 56) + F.col("grp") * (1 << 32) + F.col("seq")).alias("seq"),
        ))
        if last:
            break
        kept = runs.select("grp", "size", "kept").distinct()
        over = spans.join(kept, ["grp", "size"])
        drop = F.greatest(F.lit(0), F.least("n", F.col("kept") - F.col("g0")))
        over = over.select("part", "size", (F.col("r0") + drop).alias("r0"), (F.col("n") - drop).alias("n"), F.floor(F.col("grp") / POOL).alias("grp"), F.col("grp").alias("old"), "g0").where("n > 0")
        w = Window.partitionBy("grp", "size").orderBy("old", "g0", "part").rowsBetween(Window.unboundedPreceding, -1)
        spans = materialise(over.select("part", "size", "r0", "n", "grp", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("g0")))
        groups, level = math.ceil(groups / POOL), level + 1
    where = placed[0]
    for p in placed[1:]:
        where = where.unionByName(p)
    where = where.groupBy("part", F.col("size").alias("length")).agg(F.collect_list(F.struct("r0", "n", "skip", "per_seq", "offset", "seq")).alias("runs"))
    rank = F.row_number().over(Window.partitionBy("part", "length").orderBy("uid")) - 1
    small = small.withColumn("rank", rank.cast("long")).join(where, ["part", "length"])
    small = small.withColumn("run", F.get(F.filter("runs", lambda r: (r["r0"] <= F.col("rank")) & (F.col("rank") < r["r0"] + r["n"])), F.lit(0)))
    at = F.col("rank") - F.col("run.r0") + F.col("run.skip")
    keep = [c for c in found.columns if c != "uid"]
    small = small.select(*keep, (F.col("run.seq") + F.floor(at / F.col("run.per_seq"))).alias("sequence_id"), (F.col("run.offset") + at % F.col("run.per_seq") * F.col("length")).alias("offset"))
    full = found.where(F.col("length") >= capacity).select(*keep, (-1 - F.col("uid")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return full.unionByName(small)


def pack_documents(docs: DataFrame) -> DataFrame:
    from intlists import _tokenizer_assets as tokenizers

    return pack(pieces(docs, tokenizers.path("byte_bpe_50k.json"), tokenizers.PATTERN))


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(documents(spark, sf_dir))


QUERIES = {"op3_best_fit_packing": op3_best_fit_packing}
ORACLE_SQL: dict[str, str] = {}
