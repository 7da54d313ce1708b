"""Choosing targets: by volume, by frequency, adaptively, for a memoryless source, by pair merging."""

from __future__ import annotations

import heapq
from collections import Counter

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _top(counts: DataFrame, k: int, by: list[str], order) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy(*by).orderBy(*order))
    return counts.withColumn("rank", rank).where(F.col("rank") <= k).select(*by, "rank", "len", "target", "freq")


def by_volume(counts: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """Score: length times count."""
    return _top(counts, k, ["stream"] if by is None else by, [F.desc(F.col("len") * F.col("freq")), F.desc("freq"), F.asc("target")])


def by_frequency(counts: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """Score: count; ties to longer targets."""
    return _top(counts, k, ["stream"] if by is None else by, [F.desc("freq"), F.desc("len"), F.asc("target")])


def adaptive(counts: DataFrame, k: int, pool: int = 4) -> list[tuple[int, ...]]:
    """Committing a target takes its count from its two halves, which then rank
    anew. Works on the `pool * k` most frequent candidates on the driver, so its
    size depends on k only. For one stream."""
    rows = counts.orderBy(F.desc("freq"), F.desc("len"), F.asc("target")).limit(pool * k).collect()
    freq = {tuple(r.target): r.freq for r in rows}
    heap = [(-n, -len(t), t) for t, n in freq.items()]
    heapq.heapify(heap)
    chosen: list[tuple[int, ...]] = []
    done = set()
    while heap and len(chosen) < k:
        n, _, t = heapq.heappop(heap)
        if t in done or -n != freq[t]:
            continue
        done.add(t)
        chosen.append(t)
        half = len(t) // 2
        for part in (t[:half], t[half:]) if half else ():
            if part in freq and part not in done:
                freq[part] = max(0, freq[part] + n)
                heapq.heappush(heap, (-freq[part], -len(part), part))
    return chosen


def check_halves(counts: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Targets that are more frequent than one of their halves: stream, len, target,
    freq, side. Empty under exhaustive sampling when the width divides the block."""
    by = ["stream"] if by is None else by
    half = (F.col("len") / 2).cast("int")
    long = counts.where("len > 1")
    out = None
    for side, part in (("first", F.slice("target", 1, half)), ("second", F.slice("target", half + 1, half))):
        own = counts.select(*by, F.col("target").alias("part"), F.col("freq").alias("part_freq"))
        found = long.withColumn("part", part).join(own, [*by, "part"], "left").where(F.coalesce("part_freq", F.lit(0)) < F.col("freq"))
        found = found.select(*by, "len", "target", "freq", F.lit(side).alias("side"))
        out = found if out is None else out.unionByName(found)
    return out


def memoryless(probs: dict[int, float], k: int, width: int) -> list[tuple[int, ...]]:
    """Plurally parsable dictionary for a memoryless source: the single symbols, then
    always the likeliest string so far is extended by every symbol, entries of up
    to `width` symbols, until k strings are chosen."""
    heap = [(-p, (s,)) for s, p in probs.items()]
    heapq.heapify(heap)
    chosen = []
    while heap and len(chosen) < k:
        p, t = heapq.heappop(heap)
        chosen.append(t)
        if len(t) < width:
            for s, q in probs.items():
                heapq.heappush(heap, (p * q, (*t, s)))
    return chosen


def pair_merge(blocks: DataFrame, k: int, width: int, rounds: int = 4) -> list[tuple[int, ...]]:
    """Repeated-pair construction: each round counts adjacent pairs of the current
    symbols with one aggregation and makes the most frequent ones symbols, in
    bounded rounds. The driver holds at most k strings."""
    symbols: dict[tuple[int, ...], int] = {}
    per = max(1, k // rounds)
    rows = blocks.select("vals")
    for _ in range(rounds):
        known = sorted((t for t in symbols if len(t) > 1), key=len, reverse=True)
        counts: Counter = Counter()
        found = rows.mapInArrow(_pair_counter(known), "pair array<bigint>, split int, n bigint").groupBy("pair", "split").agg(F.sum("n").alias("n"))
        for r in found.where(F.size("pair") <= width).orderBy(F.desc("n"), F.asc("pair"), "split").limit(2 * per).collect():
            counts[tuple(r.pair)] += r.n
        for t, n in counts.most_common():
            if len(symbols) < k and t not in symbols:
                symbols[t] = n
    return sorted(symbols, key=lambda t: (-symbols[t], -len(t), t))


def _pair_counter(known: list[tuple[int, ...]]):
    by_first: dict[int, list[tuple[int, ...]]] = {}
    for t in known:
        by_first.setdefault(t[0], []).append(t)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            counts: Counter = Counter()
            for vals in batch.column(0).to_pylist():
                at, last = 0, None
                while at < len(vals):
                    own = next((t for t in by_first.get(vals[at], ()) if tuple(vals[at : at + len(t)]) == t), (vals[at],))
                    if last is not None:
                        counts[last + own, len(last)] += 1
                    last = own
                    at += len(own)
            keys = list(counts)
            yield pa.RecordBatch.from_arrays(
                [pa.array([list(k[0]) for k in keys], pa.list_(pa.int64())), pa.array([k[1] for k in keys], pa.int32()), pa.array([counts[k] for k in keys], pa.int64())], names=["pair", "split", "n"]
            )

    return run
