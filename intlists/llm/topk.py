"""Exact top-k inner products, pruned by norms and rotated partial sums.

Vectors become whole numbers, floor(scale * x). One pass sums their d x d second
moments, whose eigenvectors (the right singular vectors of the table) give a
rotation that puts most of every product into the first dimensions. The table is
range-partitioned by descending length. For a query with k results so far, a
block of vectors is skipped if |q| * (largest length in the block) stays below
the k-th score (Cauchy-Schwarz); then a vector is skipped if its partial product
over the first dimensions plus |rest of q| * |rest of v| does. What is left is
scored exactly in whole numbers. Starting thresholds come from the HEAD longest
vectors, fed to the driver's searcher in slices like those of the tasks. Bounds carry a margin far above rounding, so nothing is lost.

Queries are taken in blocks of at most QUERY_BLOCK vectors, each sent to all
partitions once, and taken back when its results are written; a block's size is
bounded by that parameter, not by the data. Every partition returns at most k rows a query, and a window keeps the best k.

Null vectors, null ids and vectors with null or non-finite components take no
part. A query's own id is never its result; ids that occur more than once are
candidates once a row, and one query. Shorter vectors count as padded with 0.
Ties go to the smaller id. Scores are exact while below 2^53. An empty table
gives an empty result; only the two named columns are read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.llm.common import materialise

SCALE, K, HEAD, QUERY_BLOCK = 1024, 10, 4096, 8192
#: Bounds (queries x vectors) that are held at once, and vectors of a slice at least.
BOUNDS, SUB = 1 << 22, 64


def whole_vectors(table: DataFrame, id_col: str, vec_col: str, scale: int = SCALE) -> DataFrame:
    """vec_id, v array<double> of whole numbers, norm; longest first."""
    vec = F.col(vec_col).cast("array<double>")
    bad = F.exists(vec, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    rows = table.where(F.col(id_col).isNotNull() & vec.isNotNull() & ~bad)
    rows = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.transform(vec, lambda x: F.floor(x * scale).cast("double")).alias("v"))
    rows = rows.withColumn("norm", F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)))
    return rows.repartitionByRange(F.desc("norm"), F.asc("vec_id")).sortWithinPartitions(F.desc("norm"), F.asc("vec_id"))


def _matrix(column, d: int) -> np.ndarray:
    """Rows of a list column, padded to d."""
    offs = np.asarray(column.offsets)
    flat = np.asarray(column.values)
    sizes = np.diff(offs)
    if len(sizes) and (sizes == d).all():
        return flat[offs[0] : offs[-1]].reshape(-1, d)
    out = np.zeros((len(sizes), d))
    for i, (a, b) in enumerate(zip(offs, offs[1:], strict=False)):
        out[i, : b - a] = flat[a:b]
    return out


def rotation(vectors: DataFrame, d: int) -> np.ndarray:
    """Eigenvectors of the summed second moments, largest first: d * d rows reach the driver."""

    def run(batches):
        total = np.zeros((d, d))
        for batch in batches:
            m = _matrix(batch.column(0), d)
            total += m.T @ m
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(d * d)), pa.array(total.ravel())], names=["at", "x"])

    sums = vectors.select("v").mapInArrow(run, "at bigint, x double").groupBy("at").agg(F.sum("x").alias("x")).toArrow()
    m = np.zeros(d * d)
    m[np.asarray(sums.column("at"))] = np.asarray(sums.column("x"))
    _, vecs = np.linalg.eigh(m.reshape(d, d))
    return np.ascontiguousarray(vecs[:, ::-1])


def _exact(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.einsum("ij,ij->i", q, c)


def _best(q, ids, score, k):
    """The k best of each query, sorted by query: indices."""
    order = np.lexsort((ids, -score, q))
    s = q[order]
    start = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]])) if len(s) else np.zeros(0, int)
    rank = np.arange(len(s)) - np.repeat(start, np.diff(np.concatenate([start, [len(s)]])))
    return order[rank < k]


class Searcher:
    """Queries with their thresholds, fed with blocks of vectors."""

    def __init__(self, ids, q, turn, k, floor_=None):
        self.ids, self.q, self.k, self.turn = ids, q, k, turn
        self.h = max(1, q.shape[1] // 4)
        r = q @ turn
        self.head = np.ascontiguousarray(r[:, : self.h])
        self.rest = np.sqrt(np.maximum((r[:, self.h :] ** 2).sum(1), 0))
        self.norm = np.sqrt((q * q).sum(1))
        self.floor = np.full(len(ids), -np.inf) if floor_ is None else floor_.copy()
        self.top = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))

    def feed(self, ids: np.ndarray, c: np.ndarray) -> None:
        """Slices of at most BOUNDS bounds, so memory depends on neither queries nor vectors."""
        step = max(SUB, BOUNDS // max(1, len(self.ids)))
        for a in range(0, len(ids), step):
            self._slice(ids[a : a + step], c[a : a + step])

    def _slice(self, ids: np.ndarray, c: np.ndarray) -> None:
        norm = np.sqrt((c * c).sum(1))
        slack = 1e-9 * (1 + self.norm * (norm.max() if len(norm) else 0))
        live = np.flatnonzero(self.norm * norm.max() + slack >= self.floor) if len(ids) else []
        if not len(live):
            return
        r = c @ self.turn
        rest = np.sqrt(np.maximum((r[:, self.h :] ** 2).sum(1), 0))
        bound = self.head[live] @ r[:, : self.h].T + self.rest[live, None] * rest + slack[live, None]
        qi, ci = np.nonzero(bound >= self.floor[live, None])
        qi = live[qi]
        own = self.ids[qi] != ids[ci]
        qi, ci = qi[own], ci[own]
        for a in range(0, len(qi), 1 << 17):
            q, i = qi[a : a + (1 << 17)], ci[a : a + (1 << 17)]
            score = _exact(self.q[q], c[i])
            ok = score >= self.floor[q]
            q, i, score = (np.concatenate(x) for x in zip(self.top, (q[ok], ids[i[ok]], score[ok]), strict=True))
            best = _best(q, i, score, self.k)
            self.top = q[best], i[best], score[best]
        q, _, score = self.top
        n = np.bincount(q, minlength=len(self.ids))
        ends = np.cumsum(n)
        full = n >= self.k
        self.floor[full] = np.maximum(self.floor[full], score[ends[full] - 1])


def top_k(table: DataFrame, is_query, k: int = K, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = SCALE) -> DataFrame:
    """query_id, rank, vec_id, score for the rows of `table` for which the Column
    `is_query` (over vec_id) holds, against all rows."""
    spark = table.sparkSession
    vectors = materialise(whole_vectors(table, id_col, vec_col, scale))
    queries = vectors.where(is_query)
    d, n = (x or 0 for x in vectors.select(F.max(F.size("v"))).first()[0:1] + queries.select(F.count_distinct("vec_id")).first()[0:1])
    schema = "query_id bigint, vec_id bigint, score bigint"
    turn = rotation(vectors, d) if d else np.zeros((0, 0))
    head = vectors.orderBy(F.desc("norm"), "vec_id").limit(HEAD).select("vec_id", "v").toArrow().combine_chunks()
    blocks = max(1, math.ceil(n / QUERY_BLOCK))
    out = None
    for b in range(blocks if n else 0):
        own = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).groupBy("vec_id").agg(F.min("v").alias("v")).orderBy("vec_id").toArrow().combine_chunks()
        ids, q = np.asarray(own.column(0)), _matrix(own.column(1).combine_chunks(), d)
        start = Searcher(ids, q, turn, k)
        start.feed(np.asarray(head.column(0)), _matrix(head.column(1).combine_chunks(), d))
        state = spark.sparkContext.broadcast((ids, q, turn, start.floor))

        def run(batches, state=state):
            ids, q, turn, floor_ = state.value
            s = Searcher(ids, q, turn, k, floor_)
            for batch in batches:
                s.feed(np.asarray(batch.column(0)), _matrix(batch.column(1), q.shape[1]))
            i, v, score = s.top
            yield pa.RecordBatch.from_arrays([pa.array(ids[i]), pa.array(v), pa.array(score.astype(np.int64))], names=["query_id", "vec_id", "score"])

        found = vectors.select("vec_id", "v").mapInArrow(run, schema)
        if blocks > 1:
            found = materialise(found)
            state.unpersist()
        out = found if out is None else out.unionByName(found)
    if out is None:
        out = spark.createDataFrame([], schema)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return out.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op2_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 100 == 0)


QUERIES = {"op2_exact_top_k": op2_exact_top_k}
ORACLE_SQL = {
    "op2_exact_top_k": f"""
with v as (select vec_id, list_transform(embedding, lambda x: floor({SCALE} * x::double)) v from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id query_id, c.vec_id, list_inner_product(q.v, c.v)::bigint score from v q, v c
  where q.vec_id % 100 = 0 and q.vec_id <> c.vec_id),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id)::integer as rank from s)
select query_id, rank, vec_id, score from r where rank <= {K}"""
}
