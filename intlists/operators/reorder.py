"""Orders of documents: by id, by source, by url, and by recursive bisection."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.operators.ordering import in_groups, running
from intlists.sources.store import drop, written


def by_source(docs: DataFrame) -> DataFrame:
    """doc_id, ord: language, source, id."""
    return running(docs.select("doc_id", "lang", "source"), ["lang", "source", "doc_id"]).select("doc_id", "ord")


def by_url(pages: DataFrame) -> DataFrame:
    """page_id, ord: host, path, id."""
    host = F.regexp_extract("url", r"://([^/?#]*)", 1)
    rows = pages.select("page_id", host.alias("host"), F.regexp_extract("url", r"://[^/?#]*(.*)$", 1).alias("path"))
    return running(rows, ["host", "path", "page_id"]).select("page_id", "ord")


#: Documents of a part that one task bisects to the end, and of a part that stays as it is.
LOCAL, LEAF = 4096, 16


def _gains(l, r, side, log2=F.log2):
    """How much cheaper a term gets when a document changes sides; a degree a costs a * log2(1 + a) less by being together."""
    cost = lambda a: a * log2(1.0 + a)
    to_right = cost(l - 1) + cost(r + 1)
    to_left = cost(l + 1) + cost(r - 1)
    if log2 is F.log2:
        return F.when(side == 0, to_right).otherwise(to_left) - cost(l) - cost(r)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(side == 0, to_right, to_left) - cost(l) - cost(r)


def halvings(n: int, most: int, iterations: int, gains) -> np.ndarray:
    """Parts of n documents, in order, after halving until none has more than `most`.
    gains(part, side): what each document's change of sides saves."""
    part = np.zeros(n, np.int64)
    places = np.arange(n)
    while np.bincount(part).max(initial=0) > most:
        order = np.lexsort((places, part))
        size = np.bincount(part)
        first = np.cumsum(size) - size
        rank = np.empty(n, np.int64)
        rank[order] = np.arange(n) - first[part[order]]
        side = (2 * (rank + 1) > size[part]).astype(np.int64)
        for _ in range(iterations):
            gain = np.round(gains(part, side), 6)
            group = part * 2 + side
            order = np.lexsort((places, -gain, group))
            count = np.bincount(group, minlength=2 * len(size))
            start = np.cumsum(count) - count
            at = np.arange(n) - start[group[order]]
            other = group[order] ^ 1
            there = at < count[other]
            partner = order[np.where(there, start[other] + at, 0)]
            swap = there & (gain[order] + gain[partner] > 0)
            side[order[swap]] ^= 1
        part = part * 2 + side
        _, part = np.unique(part, return_inverse=True)
    return part


def saved(doc: np.ndarray, key: np.ndarray, side: np.ndarray, n: int) -> np.ndarray:
    """Sums of what each document saves; key: the term and part of each posting."""
    right = np.bincount(key, side[doc])
    left = np.bincount(key, minlength=len(right)) - right
    # Both ways are looked up by term and part: there are fewer of these than postings.
    way = np.stack([_gains(left, right, np.full(len(left), s), np.log2) for s in (0, 1)], 1)
    # A side without the term has no document that could leave it.
    way[left == 0, 0] = way[right == 0, 1] = 0
    return np.bincount(doc, way[key, side[doc]], n)


def halve(doc: np.ndarray, term: np.ndarray, n: int, leaf: int, iterations: int) -> np.ndarray:
    """Parts of n documents, in order, after bisecting until none has more than `leaf`.
    doc and term: postings in numbers below n and below the number of terms."""
    kept = {"doc": doc, "term": term, "part": None}
    terms = int(term.max(initial=0)) + 1

    def gains(part, side):
        if kept["part"] is not part:
            _, key, count = np.unique(part[kept["doc"]] * terms + kept["term"], return_inverse=True, return_counts=True)
            twice = count[key] > 1  # a term of one document saves nothing, here and in any half
            key = (np.cumsum(count > 1) - 1)[key[twice]]
            kept.update(doc=kept["doc"][twice], term=kept["term"][twice], part=part, key=key)
        return saved(kept["doc"], kept["key"], side, n)

    return halvings(n, leaf, iterations, gains)


#: Documents whose parts and sides the driver holds as numbers; more are halved by joins.
HELD = 1 << 22
#: Places (terms times parts) that a task counts at a time.
PLACES = 1 << 21


def halved(postings: DataFrame, iterations: int, local: int) -> DataFrame:
    """d, part, for at most HELD documents. Terms keep the numbers of their documents in a
    table of their own; each iteration reads it once, with the parts and sides of all
    documents at hand, and returns one sum a document and task."""
    spark = postings.sparkSession
    ids = np.sort(postings.select("d").distinct().toArrow().column("d").to_numpy())
    n, context = len(ids), spark.sparkContext
    if n <= local:
        return postings.select("d").distinct().withColumn("part", F.lit(0).cast("bigint"))
    shipped_ids = context.broadcast(ids)

    def numbered(batches):
        for batch in batches:
            x = batch.column(0)
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(x.offsets, pa.array(np.searchsorted(shipped_ids.value, x.values.to_numpy()).astype(np.int32)))], names=["docs"])

    lists = postings.groupBy(F.xxhash64("term")).agg(F.collect_list("d").alias("docs")).where("size(docs) > 1").select("docs")
    lists = written(lists.mapInArrow(numbered, "docs array<int>"))

    def gains(part, side):
        state = context.broadcast((part.astype(np.int32), side.astype(np.int8), int(part.max()) + 1))

        def run(batches):
            part, side, parts = state.value
            total = np.zeros(len(part))
            for batch in batches:
                offs = np.asarray(batch.column(0).offsets).astype(np.int64)
                rows = max(1, PLACES // parts)
                for lo in range(0, batch.num_rows, rows):
                    own = offs[lo : lo + rows + 1]
                    doc = np.asarray(batch.column(0).values)[own[0] : own[-1]]
                    key = np.repeat(np.arange(len(own) - 1) * parts, np.diff(own)) + part[doc]
                    total += saved(doc, key, side, len(part))
            d = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(d), pa.array(total[d])], names=["i", "saved"])

        out = np.zeros(n)
        got = lists.mapInArrow(run, "i bigint, saved double").groupBy("i").agg(F.sum("saved").alias("saved")).toArrow()
        out[got.column("i").to_numpy()] = got.column("saved").to_numpy()
        state.destroy()
        return out

    part = halvings(n, local, iterations, gains)
    drop(lists)
    return spark.createDataFrame(pa.table({"d": ids, "part": part}))


def halved_by_joins(postings: DataFrame, iterations: int, local: int) -> DataFrame:
    """d, part, for any number of documents."""
    docs = written(postings.select("d").distinct().withColumn("part", F.lit(0).cast("bigint")))
    largest = docs.count()
    while largest > local:
        ranked = in_groups(docs, ["part"], ["d"])
        docs = written(ranked.select("d", "part", (F.col("rank") * 2 > F.col("size")).cast("int").alias("side")))
        for _ in range(iterations):
            rows = postings.select("term", "d").join(docs, "d")
            degree = rows.groupBy("part", "term").agg(F.sum(1 - F.col("side")).alias("l"), F.sum("side").alias("r"))
            move = _gains(F.col("l"), F.col("r"), F.col("side"))
            gain = rows.join(degree, ["part", "term"]).groupBy("d", "part", "side").agg((-F.round(F.sum(move), 6)).alias("loss"))
            gain = written(in_groups(gain, ["part", "side"], ["loss", "d"]).drop("size"))
            other = gain.select("part", (1 - F.col("side")).alias("side"), "rank", F.col("loss").alias("theirs"))
            swap = F.coalesce(F.col("loss") + F.col("theirs") < 0, F.lit(False))
            before, docs = docs, written(
                gain.join(other, ["part", "side", "rank"], "left").select("d", "part", F.when(swap, 1 - F.col("side")).otherwise(F.col("side")).alias("side"))
            )
            drop(before, gain)
        docs = docs.select("d", (F.col("part") * 2 + F.col("side")).alias("part"))
        largest = -(-largest // 2)
    return docs


def bisect(postings: DataFrame, iterations: int = 2, local: int = LOCAL, leaf: int = LEAF, held: int = HELD) -> DataFrame:
    """d, ord. Documents are halved until parts hold at most `leaf`; in each part,
    `iterations` times, documents swap sides in pairs when that lowers the logarithmic
    cost of the terms' degrees on both sides. Parts of more than `local` documents
    are halved over the whole cluster: from numbers that the driver holds, or, beyond
    `held` documents, by joins and aggregates with ranks over ranges; smaller ones each go
    to one task with their postings and are bisected there to the end."""
    few = postings.select(F.count_distinct("d")).first()[0] <= held
    docs = written((halved if few else halved_by_joins)(postings, iterations, local))

    def rest(table: pa.Table) -> pa.Table:
        ids, doc = np.unique(table.column("d").to_numpy(), return_inverse=True)
        term = np.unique(table.column("t").to_numpy(), return_inverse=True)[1]
        part = halve(doc, term, len(ids), leaf, iterations)
        place = np.empty(len(ids), np.int64)
        place[np.lexsort((np.arange(len(ids)), part))] = np.arange(len(ids))
        return pa.table({"d": ids, "part": np.full(len(ids), table.column("part")[0].as_py()), "place": place})

    rows = postings.select("d", F.xxhash64("term").alias("t")).join(docs, "d")
    placed = written(rows.groupBy("part").applyInArrow(rest, "d bigint, part bigint, place bigint"))
    heads = running(placed.groupBy("part").agg(F.count("*").alias("m")), ["part"], F.col("m"), "through")
    return placed.join(heads, "part").select("d", (F.col("through") - F.col("m") + F.col("place") + 1).alias("ord"))
