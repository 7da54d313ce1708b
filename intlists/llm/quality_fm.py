"""Quality classifier: a factorisation machine over hashed words and structure.

A text becomes a sparse vector: the distinct lower-cased words hashed into
WORD_SLOTS columns (each worth 1 / sqrt(distinct columns)), hashed shapes of the
words (case, digit and punctuation classes), and bucketed structure statistics
(length, mean word length, symbol, upper-case, digit, line and repetition
ratios). Labels, language, source and id are never inputs.

score = sigmoid(w0 + sum w_i x_i + 1/2 sum_f ((sum v_if x_i)^2 - sum v_if^2 x_i^2)):
all pairwise interactions in time linear in the words of a text.

Training takes at most TRAIN_ROWS labelled rows (the bound is this parameter; the
rows are those of smallest hash of their id, so the choice does not depend on
order or partitioning); the model has WORD_SLOTS + SHAPE_SLOTS + 8 * BUCKETS
columns of 1 + RANK numbers whatever the data, and is sent to the executors.
Scoring reads whole texts of all rows, in chunks.

Null and empty texts have structure columns only and are scored. Without
labelled rows of both kinds every score is 0.5. Repeated rows score equally; of
an id labelled more than once the smaller label counts. Empty tables give an
empty result. Only the named columns are read, so further columns can't clash.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import documents, lowered, mix64, quoted, text_chunks, word_hashes, words_of

TRAIN_ROWS = 8_000
WORD_SLOTS, SHAPE_SLOTS, BUCKETS, RANK = 1 << 14, 1 << 10, 16, 8
STATS = 8
COLUMNS = WORD_SLOTS + SHAPE_SLOTS + STATS * BUCKETS
EPOCHS, BATCH, RATE, DECAY, SEED = 12, 256, 0.05, 1e-4, 17
THRESHOLD = 0.3

_CLASS = np.zeros(256, np.uint8)
for _c in range(256):
    _ch = chr(_c)
    _CLASS[_c] = 4 if _c >= 128 else 1 if "a" <= _ch <= "z" else 2 if "A" <= _ch <= "Z" else 3 if "0" <= _ch <= "9" else 5 + (_c % 11) if _c > 32 else 0


def features(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row pointers, columns and values of a run of texts."""
    n = len(offs) - 1
    starts, ends, first = words_of(data, offs)
    counts = np.diff(first)
    doc = np.repeat(np.arange(n), counts)
    hashes = word_hashes(lowered(data), starts, ends)
    slots = (hashes % np.uint64(WORD_SLOTS)).astype(np.int64)
    kinds = _CLASS[data]
    last, head = kinds[np.maximum(ends - 1, 0)] if len(ends) else kinds[:0], kinds[starts] if len(starts) else kinds[:0]
    length = np.minimum(ends - starts, 15)
    shape = mix64((head.astype(np.uint64) << np.uint64(16)) | (last.astype(np.uint64) << np.uint64(8)) | length.astype(np.uint64))
    shape = WORD_SLOTS + (shape % np.uint64(SHAPE_SLOTS)).astype(np.int64)
    keys = np.unique(np.concatenate([doc * COLUMNS + slots, doc * COLUMNS + shape]))
    row, col = keys // COLUMNS, keys % COLUMNS
    own = np.bincount(row, minlength=n)
    values = (1 / np.sqrt(np.maximum(own, 1)))[row]

    size = np.diff(offs)
    per = lambda mask: np.diff(np.concatenate([[0], np.cumsum(mask)])[offs])
    distinct = np.bincount(row[col < WORD_SLOTS], minlength=n)
    words, letters = np.maximum(counts, 1), np.maximum(size, 1)
    stats = [
        np.log2(1 + counts) / 16,
        per(kinds != 0) / words / 16,
        per(kinds >= 5) / words / 4,
        per(kinds == 2) / letters * 2,
        per(kinds == 3) / letters * 4,
        per(data == 10) / words * 2,
        distinct / words,
        per(data == 33) / words,
    ]
    bucket = np.stack([np.clip((s * BUCKETS).astype(np.int64), 0, BUCKETS - 1) for s in stats], 1)
    bucket += WORD_SLOTS + SHAPE_SLOTS + np.arange(STATS) * BUCKETS
    row = np.concatenate([row, np.repeat(np.arange(n), STATS)])
    col = np.concatenate([col, bucket.ravel()])
    values = np.concatenate([values, np.full(n * STATS, 0.5)])
    order = np.argsort(row, kind="stable")
    return np.concatenate([[0], np.cumsum(np.bincount(row, minlength=n))]), col[order], values[order]


class Machine:
    def __init__(self):
        rng = np.random.default_rng(SEED)
        self.w0, self.w = 0.0, np.zeros(COLUMNS)
        self.v = rng.normal(0, 0.02, (COLUMNS, RANK))
        self.trained = False

    def raw(self, ptr, col, val):
        at = ptr[:-1]
        xv = val[:, None] * self.v[col]
        s = np.add.reduceat(xv, at)
        return self.w0 + np.add.reduceat(val * self.w[col], at) + 0.5 * (s * s - np.add.reduceat(xv * xv, at)).sum(1), s

    def score(self, ptr, col, val) -> np.ndarray:
        if not self.trained or len(ptr) == 1:
            return np.full(len(ptr) - 1, 0.5)
        return 1 / (1 + np.exp(-np.clip(self.raw(ptr, col, val)[0], -30, 30)))

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray) -> Machine:
        """AdaGrad on the log loss; rows are (columns, values)."""
        if len(set(labels.tolist())) < 2:
            return self
        rng = np.random.default_rng(SEED)
        g0, gw, gv = 1e-8, np.full(COLUMNS, 1e-8), np.full((COLUMNS, RANK), 1e-8)
        self.w0 = float(np.log(labels.mean() / (1 - labels.mean())))
        for _ in range(EPOCHS):
            order = rng.permutation(len(rows))
            for at in range(0, len(rows), BATCH):
                own = order[at : at + BATCH]
                ptr = np.concatenate([[0], np.cumsum([len(rows[i][0]) for i in own])])
                col, val = np.concatenate([rows[i][0] for i in own]), np.concatenate([rows[i][1] for i in own])
                z, s = self.raw(ptr, col, val)
                e = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - labels[own]) / len(own)
                each = np.repeat(e, np.diff(ptr)) * val
                used, back = np.unique(col, return_inverse=True)
                dw = np.bincount(back, each, len(used)) + DECAY * self.w[used]
                inner = each[:, None] * (np.repeat(s, np.diff(ptr), 0) - val[:, None] * self.v[col])
                dv = np.stack([np.bincount(back, inner[:, f], len(used)) for f in range(RANK)], 1) + DECAY * self.v[used]
                g0 += e.sum() ** 2
                gw[used] += dw * dw
                gv[used] += dv * dv
                self.w0 -= RATE * e.sum() / np.sqrt(g0)
                self.w[used] -= RATE * dw / np.sqrt(gw[used])
                self.v[used] -= RATE * dv / np.sqrt(gv[used])
        self.trained = True
        return self


def held_out(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5, is 0: never trained on."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS) -> Machine:
    """docs: doc_id, text; labels: doc_id, quality."""
    chosen = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"))
    chosen = chosen.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = chosen.groupBy("doc_id").agg(F.min("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")

    def run(batches):
        for batch in batches:
            cols, vals = [], []
            for _, data, offs in text_chunks(batch.column(1)):
                ptr, col, val = features(data, offs)
                cols += [col[a:b].astype("<i4").tobytes() for a, b in zip(ptr, ptr[1:], strict=False)]
                vals += [val[a:b].astype("<f4").tobytes() for a, b in zip(ptr, ptr[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(cols, pa.binary()), pa.array(vals, pa.binary())], names=["doc_id", "quality", "cols", "vals"])

    rows = picked.mapInArrow(run, "doc_id bigint, quality int, cols binary, vals binary").toArrow()
    cols, vals = rows.column("cols").to_pylist(), rows.column("vals").to_pylist()
    order = sorted(range(len(cols)), key=lambda i: (rows.column("doc_id")[i].as_py(), cols[i], vals[i]))[:bound]
    pairs = [(np.frombuffer(cols[i], "<i4").astype(np.int64), np.frombuffer(vals[i], "<f4").astype(float)) for i in order]
    marks = np.array(rows.column("quality").to_pylist(), float)[order] if order else np.zeros(0)
    return Machine().fit(pairs, marks)


def score(docs: DataFrame, model: Machine, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and score of every row."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return _scored(rows, model, ["doc_id"], "text", "score")


def kept_documents(docs: DataFrame, model: Machine, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of `docs`, with all their columns, that score at least the threshold."""
    name = "score"
    while name in map(str.lower, docs.columns):
        name += "_"
    return _scored(docs, model, docs.columns, text_col, name).where(F.col(f"`{name}`") >= threshold).drop(name)


def _scored(docs: DataFrame, model: Machine, columns: list[str], text_col: str, name: str) -> DataFrame:
    state = docs.sparkSession.sparkContext.broadcast((model.trained, model.w0, model.w.astype(np.float32), model.v.astype(np.float32)))
    places, text = [docs.columns.index(c) for c in columns], docs.columns.index(text_col)

    def run(batches):
        m = Machine()
        m.trained, m.w0, m.w, m.v = state.value
        for batch in batches:
            out = [m.score(*features(data, offs)) for _, data, offs in text_chunks(batch.column(text))]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in places), pa.array(np.concatenate([np.zeros(0), *out]), pa.float64())], names=[*columns, name])

    kinds = dict(docs.dtypes)
    return docs.toDF(*(f"c{i}" for i in range(len(docs.columns)))).mapInArrow(run, ", ".join(f"{quoted(c)} {kinds[c]}" for c in columns) + f", `{name}` double")


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score(docs, model).select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted")
    )


QUERIES = {"op9_quality_classifier": op9_quality_classifier}
ORACLE_SQL: dict[str, str] = {}
