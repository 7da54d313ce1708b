"""Boolean and ranked retrieval on a stored index (index.py) of terms.

No text is read. The `lists` table gives a term's statistics, the `skips` table the
range of documents and the largest frequency of each block; both are pruned by list
bucket. Payloads are decoded only for blocks that can still matter. list_id is the
term's 64-bit hash, so terms find their lists without a lookup."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.operators import index as I

#: Ranges of documents that a collection is divided into to bring blocks and documents together.
RANGES = 4096
#: Blocks of largest possible part that are decoded to find a first threshold.
SEEDS = 8


def ids_of(spark: SparkSession, terms: list[str]) -> dict[int, str]:
    """list_id -> term."""
    terms = sorted(set(terms))
    found = spark.sql("select 1").select(*[F.xxhash64(F.lit(t)).alias(f"h{i}") for i, t in enumerate(terms)]).first()
    return dict(zip(found, terms, strict=True)) if terms else {}


def _named(names: dict[int, str]) -> Column:
    return reduce(lambda c, x: c.when(F.col("list_id") == x[0], F.lit(x[1])), names.items(), F.when(F.lit(False), F.lit("")))


def _width(index: I.Index) -> int:
    return max(1, -(-(index.n["documents"] or 1) // RANGES))


def _range(d: Column, width: int) -> Column:
    return F.floor(d / width)


def _ranges(rows: DataFrame, width: int) -> DataFrame:
    """Rows of `skips`, once for each range that the block touches: at most RANGES + 1."""
    return rows.withColumn("part", F.explode(F.sequence(_range(F.col("lo"), width), _range(F.col("last"), width))))


def postings(index: I.Index, names: dict[int, str], live: DataFrame | None = None) -> DataFrame:
    """term, d, f of some lists; with `live` (list_id, block_no), of these blocks only."""
    rows = I.of_lists(index, index.rows, list(names))
    if live is not None:
        rows = rows.join(live, ["list_id", "block_no"], "left_semi")
    return I.decoded(index, rows).select(_named(names).alias("term"), "d", "f")


def lookup(index: I.Index, terms: list[str]) -> DataFrame:
    """term, d, f"""
    return postings(index, ids_of(index.rows.sparkSession, terms))


def statistics(index: I.Index, names: dict[int, str]) -> dict[int, int]:
    """list_id -> document frequency of the terms that occur; a row a term."""
    found = I.of_lists(index, I.table(index, "lists"), list(names)).select("list_id", "df").collect()
    return {r.list_id: r.df for r in found}


def blocks_around(index: I.Index, list_id: int, documents: DataFrame) -> DataFrame:
    """list_id, block_no of the blocks of a list whose range holds one of the documents (d)."""
    width = _width(index)
    skips = _ranges(I.of_lists(index, I.table(index, "skips"), [list_id]).select("list_id", "block_no", "lo", "last"), width)
    near = documents.select(F.col("d").alias("wanted"), _range(F.col("d"), width).alias("near"))
    hit = (skips["part"] == near["near"]) & (near["wanted"] >= skips["lo"]) & (near["wanted"] <= skips["last"])
    return skips.join(near, hit, "left_semi").select("list_id", "block_no").distinct()


def all_of(index: I.Index, terms: list[str]) -> DataFrame:
    """Documents that hold every term: d. The shortest list is decoded; of the others only
    blocks around a document that is still possible."""
    names = ids_of(index.rows.sparkSession, terms)
    df = statistics(index, names)
    order = sorted(names, key=lambda i: (df.get(i, 0), i))
    found = postings(index, {order[0]: names[order[0]]}).select("d")
    if len(df) < len(names):
        return found.where(F.lit(False))
    for i in order[1:]:
        own = postings(index, {i: names[i]}, blocks_around(index, i, found))
        found = found.join(own.select("d"), "d", "left_semi")
    return found


def any_of(index: I.Index, terms: list[str]) -> DataFrame:
    return lookup(index, terms).select("d").distinct()


def without(index: I.Index, terms: list[str], unwanted: list[str]) -> DataFrame:
    """Documents with one of `terms` and none of `unwanted`, whose lists are decoded only around the former."""
    found = any_of(index, terms)
    for i, term in ids_of(index.rows.sparkSession, unwanted).items():
        found = found.join(postings(index, {i: term}, blocks_around(index, i, found)).select("d"), "d", "left_anti")
    return found


def next_geq(index: I.Index, term: str, d: int) -> DataFrame:
    """The first posting of a term at or behind a document: one block is decoded."""
    names = ids_of(index.rows.sparkSession, [term])
    live = I.of_lists(index, I.table(index, "skips"), list(names)).where(F.col("last") >= d).orderBy("block_no").limit(1).select("list_id", "block_no")
    return postings(index, names, live).where(F.col("d") >= d).orderBy("d").limit(1)


def vocabulary(index: I.Index) -> DataFrame:
    """term, df, cf, max_f of all terms, from the table of lists."""
    return I.table(index, "lists").select("term", "df", "cf", "max_f")


def block_ranges(index: I.Index) -> DataFrame:
    """term, block_no, lo, hi, max_f: what skipping needs of each block."""
    terms = I.table(index, "lists").select("list_id", "term")
    return I.table(index, "skips").join(terms, "list_id").select("term", "block_no", "lo", F.col("last").alias("hi"), "max_f")


def weights(index: I.Index, names: dict[int, str]) -> dict[int, int]:
    """1000 times the logarithm of documents over document frequency, in whole numbers."""
    rows = I.of_lists(index, I.table(index, "lists"), list(names))
    w = F.floor(F.round(1000 * F.log2(F.lit(float(index.n["documents"])) / F.col("df")), 6)).cast("bigint")
    return {r.list_id: r.w for r in rows.select("list_id", w.alias("w")).collect()}


def _weight(names: dict[int, str], w: dict[int, int], key: str = "term") -> Column:
    out = F.when(F.lit(False), F.lit(0).cast("bigint"))
    for i, x in w.items():
        out = out.when(F.col(key) == (names[i] if key == "term" else i), F.lit(x).cast("bigint"))
    return out


def live_blocks(index: I.Index, names: dict[int, str], w: dict[int, int], k: int) -> tuple[DataFrame, DataFrame]:
    """Blocks (list_id, block_no) and ranges of documents (part) that can hold one of the k
    best. A few blocks with the largest possible parts give a threshold: the k-th best
    score that they alone make. A range of documents is live if the largest parts of
    its blocks together reach it."""
    width = _width(index)
    skips = I.of_lists(index, I.table(index, "skips"), list(names)).select("list_id", "block_no", "lo", "last", (F.col("max_f") * _weight(names, w, "list_id")).alias("bound"))
    seeds = skips.orderBy(F.desc("bound"), "list_id", "block_no").limit(SEEDS).select("list_id", "block_no")
    some = postings(index, names, seeds).groupBy("d").agg(F.sum(F.col("f") * _weight(names, w)).alias("score"))
    least, found = some.orderBy(F.desc("score")).limit(k).agg(F.min("score"), F.count("*")).first()
    parts = _ranges(skips, width)
    bound = parts.groupBy("part", "list_id").agg(F.max("bound").alias("bound")).groupBy("part").agg(F.sum("bound").alias("bound"))
    live = bound.where(F.col("bound") >= (least if found == k else 0)).select("part")
    return parts.join(live, "part", "left_semi").select("list_id", "block_no").distinct(), live


def top_k(index: I.Index, terms: list[str], k: int, prune: bool = False) -> DataFrame:
    """d, score of the k best; score = sum of f * w, ties to the smaller d. With `prune`,
    only blocks of `live_blocks` are decoded."""
    names = ids_of(index.rows.sparkSession, terms)
    w = weights(index, names)
    names = {i: names[i] for i in w}
    if prune and names:
        blocks, live = live_blocks(index, names, w, k)
        rows = postings(index, names, blocks).withColumn("part", _range(F.col("d"), _width(index))).join(live, "part", "left_semi")
    else:
        rows = postings(index, names)
    scored = rows.groupBy("d").agg(F.sum(F.col("f") * _weight(names, w)).alias("score"))
    return scored.orderBy(F.desc("score"), "d").limit(k)


def bm25(index: I.Index, terms: list[str], k: int, lengths: DataFrame, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """d, score (rounded) of the k best under BM25. lengths: d, length of all documents with postings."""
    names, documents = ids_of(index.rows.sparkSession, terms), index.n["documents"]
    df = {names[i]: n for i, n in statistics(index, names).items()}
    mean = lengths.agg(F.avg("length")).first()[0] or 1.0
    n = F.when(F.lit(False), F.lit(0))
    for term, x in df.items():
        n = n.when(F.col("term") == term, F.lit(x))
    rows = postings(index, names).join(lengths, "d").withColumn("df", n)
    idf = F.log(1 + (documents - F.col("df") + 0.5) / (F.col("df") + 0.5))
    part = idf * F.col("f") * (k1 + 1) / (F.col("f") + k1 * (1 - b + b * F.col("length") / F.lit(mean)))
    scored = rows.groupBy("d").agg(F.round(F.sum(part), 6).alias("score"))
    return scored.orderBy(F.desc("score"), "d").limit(k)
