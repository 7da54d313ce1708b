"""A complete index: trained books, encoded full blocks, tails, layouts; how to
build, write, read and decode it.

On disk: `blocks`, payload rows by stream and list bucket; `skips`, one row a block
with its documents' range and largest frequency; `lists`, one row a list; `codebook`
and `manifest`. Retrieval (query.py) decides on `skips` and `lists` which payloads it
decodes at all."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.operators import blocks as B
from intlists.operators import codebook as K
from intlists.operators import context as X
from intlists.operators import decode as D
from intlists.operators import encode as E
from intlists.operators import layout as L
from intlists.operators import sampling, select
from intlists.schemas import BLOCK
from intlists.sources import store


@dataclass
class Params:
    b: int = 8
    width: int = 16
    size: int = BLOCK
    score: str = "frequency"
    period: object = "exhaustive"
    mode: str = "single"  # single, by_context, exhaustive
    context: str = "loglog"  # or log2, max_median
    narrow: bool = False  # with contexts: books of 8 bits beside those of b
    method: str = "greedy"
    layout: str = "packed"
    copy: str = "flat"  # or constant, variable
    tail: str = "interp"
    value_bits: int = 32

    @property
    def contexts(self) -> bool:
        return self.mode != "single"


@dataclass
class Index:
    params: Params
    books: dict[str, dict[int, K.Book]]
    rows: DataFrame  # encoded blocks, tails among them
    cut: DataFrame | None = None  # the blocks that were encoded, one row for both streams
    n: dict = field(default_factory=dict)

    @property
    def full(self) -> DataFrame:
        return self.rows.where(F.col("selector") >= 0)

    @property
    def tails(self) -> DataFrame:
        return self.rows.where(F.col("selector") < 0)


def train(full: DataFrame, p: Params, counts: DataFrame | None = None) -> dict[str, dict[int, K.Book]]:
    """stream -> selector -> Book. Only chosen targets reach the driver: at most
    2^b a book, whatever the input holds. counts: exhaustive counts of this width or a
    larger one, for books without contexts; they are made here if not given."""
    by = ["stream"]
    if p.contexts:
        full, by = X.with_context(full, p.context), ["stream", "context"]
    if counts is None:
        counts = sampling.count_targets(full, p.width, p.period, by, p.size)
    elif p.contexts or p.period != "exhaustive":
        raise ValueError("given counts are exhaustive and without contexts")
    else:
        counts = counts.where(F.col("len") <= p.width)
    room = K.capacity(p.b, p.width, p.size, p.value_bits)
    chosen = (select.by_volume if p.score == "volume" else select.by_frequency)(counts, room, by)
    found: dict[str, dict[int, list]] = {s: {} for s in ("docids", "freqs")}
    rows = chosen.select("stream", F.col("context") if p.contexts else F.lit(0).alias("context"), "rank", "target").toArrow().sort_by("rank")
    for stream, context, target in zip(*(rows.column(c).to_pylist() for c in ("stream", "context", "target")), strict=True):
        found[stream].setdefault(context, []).append(tuple(target))
    out: dict[str, dict[int, K.Book]] = {}
    for stream, own in found.items():
        out[stream] = {s: K.Book(p.b, p.width, p.size, t, p.value_bits) for s, t in own.items()} or {0: K.Book(p.b, p.width, p.size, [], p.value_bits)}
        if p.contexts and p.narrow and p.b > 8:
            out[stream] |= {E.NARROW + s: book.prefix(8) for s, book in list(out[stream].items())}
    return out


def build(postings: DataFrame, p: Params, books=None, stored: bool = False) -> Index:
    """Blocks are cut and written once, for training and for encoding; with `stored` the
    encoded rows are, too, for callers that read them more than once."""
    cut = store.written(B.cut_both(postings, p.size))
    rows = B.split_streams(cut)
    books = train(rows.where(F.col("n") == p.size), p) if books is None else books
    encoded = E.encode(rows, books, p.mode, p.method, p.tail, p.context)
    return Index(p, books, store.written(encoded) if stored else encoded, cut)


def restore(index: Index) -> DataFrame:
    """list_id, d, f of a whole index."""
    p = index.params
    return B.zip_streams(D.decode(index.rows, index.books, p.layout, p.copy, p.tail, documents=True), documents=True)


def dictionary_bytes(books: dict[int, K.Book], kind: str) -> int:
    if kind == "shared":
        return L.overlapped_shared(books)[1]
    own = {s: b for s, b in books.items() if s < E.NARROW}  # narrow books are prefixes: no memory of their own
    return sum(x.nbytes for x in L.per_context(own, kind).values())


#: Payload bytes of a bucket, fewest buckets, and blocks of a list that one task writes.
BUCKET_BYTES, FEWEST, RUN = 64 << 20, 16, 4096


def write(index: Index, path: str, buckets: int | None = None, terms: DataFrame | None = None, documents: int | None = None) -> None:
    """Payload rows clustered by list, in as many buckets as their bytes need; a long list
    is written by several tasks. Payloads are dense already and stay uncompressed. The
    manifest holds parameters, books a table of their own. terms: term, list_id."""
    spark = index.rows.sparkSession
    rows = index.rows if "_table_path" in vars(index.rows) else store.written(index.rows)
    total = rows.agg(F.sum("nbytes")).first()[0] or 0
    buckets = buckets or max(FEWEST, math.ceil(total / 2 / BUCKET_BYTES))
    bucket = F.pmod("list_id", F.lit(buckets)).cast("int").alias("list_bucket")

    def stored(frame: DataFrame, name: str, by: list[str], *run) -> None:
        frame = frame.repartition(*by, *run).sortWithinPartitions(*by, *[c for c in ("list_id", "block_no") if c in frame.columns])
        frame.write.mode("overwrite").option("compression", "uncompressed").partitionBy(*by).parquet(f"{path}/{name}")

    keep = rows.select("stream", "list_id", "block_no", "n", "base", "last", "selector", "codec", "codes", "units", "nbytes", "payload", bucket)
    stored(keep, "blocks", ["stream", "list_bucket"], F.floor(F.col("block_no") / RUN))
    if index.cut is not None:
        skips = index.cut.select(
            "list_id", "block_no", "n", "base", (F.col("base") + F.element_at("gaps", 1)).alias("lo"), "last",
            F.array_max("freqs").alias("max_f"), F.aggregate("freqs", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("sum_f"), bucket,
        )
        stored(skips, "skips", ["list_bucket"], F.floor(F.col("block_no") / RUN))
        lists = spark.read.parquet(f"{path}/skips").groupBy("list_bucket", "list_id").agg(F.count("*").alias("blocks"), F.sum("n").alias("df"), F.sum("sum_f").alias("cf"), F.max("max_f").alias("max_f"))
        if terms is not None:
            lists = lists.join(terms.select("list_id", "term").distinct(), "list_id")
        stored(lists, "lists", ["list_bucket"])
    K.to_frame(spark, {(s, c): b for s, own in index.books.items() for c, b in own.items()}).coalesce(1).write.mode("overwrite").parquet(f"{path}/codebook")
    made = index.params.__dict__ | {"buckets": buckets, "documents": documents}
    spark.createDataFrame([(json.dumps(made),)], "manifest string").coalesce(1).write.mode("overwrite").json(f"{path}/manifest")
    if rows is not index.rows:
        store.drop(rows)


def read(spark: SparkSession, path: str) -> Index:
    made = json.loads(spark.read.json(f"{path}/manifest").first().manifest)
    kept = {k: made.pop(k) for k in ("buckets", "documents")}
    p = Params(**made)
    books: dict[str, dict[int, K.Book]] = {}
    for (stream, c), book in K.books(spark.read.parquet(f"{path}/codebook"), p.size, p.value_bits).items():
        books.setdefault(stream, {})[c] = book
    return Index(p, books, spark.read.parquet(f"{path}/blocks"), None, kept | {"path": path})


def table(index: Index, name: str) -> DataFrame:
    """skips or lists of a stored index."""
    return index.rows.sparkSession.read.parquet(f"{index.n['path']}/{name}")


def of_lists(index: Index, rows: DataFrame, list_ids: list[int]) -> DataFrame:
    """Rows of some lists; in a stored index only their buckets are read."""
    keep = F.col("list_id").isin(*list_ids)
    if "buckets" in index.n:
        keep &= F.col("list_bucket").isin(*sorted({i % index.n["buckets"] for i in list_ids}))
    return rows.where(keep)


def decoded(index: Index, rows: DataFrame) -> DataFrame:
    """list_id, d, f of some encoded rows (both streams of each block)."""
    p = index.params
    return B.zip_streams(D.decode(rows, index.books, p.layout, p.copy, p.tail, documents=True), documents=True)


def read_list(index: Index, list_ids: list[int], first: int | None = None, last: int | None = None) -> DataFrame:
    """Postings of some lists, of documents first .. last only: buckets prune
    partitions, list and document ranges prune row groups and blocks."""
    rows = of_lists(index, index.rows, list_ids)
    if first is not None:
        rows = rows.where(F.col("last") >= first)
    if last is not None:
        rows = rows.where(F.col("base") < last)
    found = decoded(index, rows)
    if first is not None:
        found = found.where(F.col("d") >= first)
    return found if last is None else found.where(F.col("d") <= last)
