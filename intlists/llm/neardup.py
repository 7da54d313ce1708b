"""MinHash near-dedup with SetSketch registers.

A document's set is its distinct 5-word shingles. Every register holds the
exponentially spaced, truncated minimum of a hash over the set; registers of
unions are the maxima of registers (`merge`), and equal registers are as likely
as sets are alike.

1. One pass sketches all documents. Equal sets (128-bit sums of hashes) become one class.
2. Classes are banded on REGISTERS / BAND_ROWS bands of register values; a pair
   at the threshold misses all bands with a probability below 1e-6.
3. Within a bucket the joint likelihood of the two sketches estimates the
   similarity; estimates far below the threshold (5 standard deviations) are no
   candidates. A bucket returns a spanning forest of its candidates, never all
   pairs; the forests' components are families. Buckets of more than CROWD
   classes are compared chunk against chunk in different tasks.
4. Within a family, full sets decide: intersections of blocks of at most BLOCK
   classes against blocks, as products of incidence matrices. Confirmed links
   come back as a spanning forest of the block pair and give the components.

Components use star contraction with one written table a round. Hot classes,
buckets and centres are joined against sides of one row a key only.

Texts without words have empty sets and link with nothing; null texts are empty.
Repeated rows share their doc_id's component; where a doc_id names different texts,
the smallest stands for all its rows. Rows without a doc_id are kept and have no
component. Empty tables give an empty result; only the id and text
columns are read, so further columns can't clash.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import POWERS_A, documents, drop, lowered, materialise, mix64, range_hashes, text_chunks, word_hashes, words_of

SHINGLE, PERCENT = 5, 85
BAND_ROWS, REGISTERS = 4, 112
#: Spacing of the registers, their scale and largest value.
BASE, SCALE, TOP = 1.001, 20.0, 65535
CROWD, BLOCK = 4096, 256
MARGIN_SIGMAS = 5
_U = np.uint64
_XOR = mix64(np.arange(1, REGISTERS + 1, dtype=_U) * _U(0x9E3779B97F4A7C15))
_MUL = mix64(np.arange(1, REGISTERS + 1, dtype=_U) * _U(0xC2B2AE3D27D4EB4F)) | _U(1)


def shingle_sets(data: np.ndarray, offs: np.ndarray, width: int = SHINGLE):
    """Distinct shingle hashes of each text, sorted: row pointers and hashes."""
    data = lowered(data)
    starts, ends, first = words_of(data, offs)
    counts = np.diff(first)
    n = np.where(counts >= width, counts - width + 1, np.minimum(counts, 1))
    doc = np.repeat(np.arange(len(counts)), n)
    begin = first[:-1][doc] + np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
    words = word_hashes(data, starts, ends)
    hashes = range_hashes(words, begin, begin + np.minimum(counts, width)[doc], POWERS_A)
    order = np.lexsort((hashes, doc))
    hashes, doc = hashes[order], doc[order]
    new = np.ones(len(doc), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (doc[1:] != doc[:-1])
    hashes, doc = hashes[new], doc[new]
    return np.concatenate([[0], np.cumsum(np.bincount(doc, minlength=len(counts)))]), hashes


def registers(ptr: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """SetSketch registers (sets x REGISTERS, uint16); sets must not be empty."""
    out = np.empty((len(ptr) - 1, REGISTERS))
    for i in range(REGISTERS):
        out[:, i] = np.minimum.reduceat((hashes ^ _XOR[i]) * _MUL[i], ptr[:-1])
    least = -np.log1p(-(out / 2.0**64 + 2.0**-66).clip(max=1 - 2.0**-53)) / SCALE
    return np.clip(np.floor(1 - np.log(least) / np.log(BASE)), 0, TOP).astype(np.uint16)


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Registers of the union."""
    return np.maximum(a, b)


def joint_similarity(more, less, same, n, m):
    """Most likely similarity of sets of n and m elements, given how many registers
    of the first are larger, smaller and equal. For a spacing near 1 the three
    probabilities are u - vJ, v - uJ and J, and the likelihood's maximum is the
    smaller root of a quadratic."""
    u, v = n / (n + m), m / (n + m)
    a = u * v * (more + less + same)
    b = same * (u * u + v * v) + more * v * v + less * u * u
    c = same * u * v
    return (b - np.sqrt(np.maximum(b * b - 4 * a * c, 0))) / (2 * a)


def floor_of(percent: int) -> float:
    j = percent / 100
    return j - MARGIN_SIGMAS * np.sqrt(j * (1 - j) / REGISTERS)


def _sketches(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            ids = batch.column(0)
            for row, data, offs in text_chunks(batch.column(1)):
                ptr, hashes = shingle_sets(data, offs)
                n = np.diff(ptr)
                full = np.flatnonzero(n)
                f1, f2 = np.zeros(len(n), _U), np.zeros(len(n), _U)
                regs = [None] * len(n)
                if len(full):
                    own = np.append(ptr[full], ptr[-1])
                    f1[full] = np.add.reduceat(mix64(hashes + _U(1)), own[:-1])
                    f2[full] = np.add.reduceat(mix64(hashes ^ _U(0x5851F42D4C957F2D)), own[:-1])
                    for i, r in zip(full.tolist(), registers(own, hashes), strict=True):
                        regs[i] = r.tobytes()
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(row, len(n)), pa.array(n.astype(np.int64)), pa.array(f1.view(np.int64)), pa.array(f2.view(np.int64)), pa.array(regs, pa.binary())],
                    names=["doc_id", "n", "f1", "f2", "regs"],
                )

    return docs.mapInArrow(run, "doc_id bigint, n bigint, f1 bigint, f2 bigint, regs binary")


def _bands(reps: DataFrame) -> DataFrame:
    """doc_id and one bucket key for each band."""

    def run(batches):
        for batch in batches:
            regs = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint16).reshape(-1, REGISTERS // BAND_ROWS, BAND_ROWS)
            keys = np.ascontiguousarray(regs).view(_U)[:, :, 0]
            keys = mix64(keys + mix64(np.arange(1, keys.shape[1] + 1, dtype=_U)))
            ids = np.repeat(np.asarray(batch.column(0)), keys.shape[1])
            for a in range(0, len(ids), 1 << 17):
                yield pa.RecordBatch.from_arrays([pa.array(ids[a : a + (1 << 17)]), pa.array(keys.ravel()[a : a + (1 << 17)].view(np.int64))], names=["doc_id", "bucket"])

    return reps.select("doc_id", "regs").mapInArrow(run, "doc_id bigint, bucket bigint")


class Forest:
    """Union-find over 0 .. n - 1 that remembers which links joined something."""

    def __init__(self, n: int):
        self.up, self.links = list(range(n)), []

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = i = self.up[self.up[i]]
        return i

    def link(self, i: int, j: int) -> None:
        a, b = self.root(i), self.root(j)
        if a != b:
            self.up[max(a, b)] = min(a, b)
            self.links.append((i, j))


def _likely(regs, n, left: np.ndarray, right: np.ndarray, percent: int) -> np.ndarray:
    """Candidates between two index arrays, as a mask (left x right)."""
    out = np.zeros((len(left), len(right)), bool)
    for k, i in enumerate(left):
        a, b = regs[i], regs[right]
        same = (a == b).sum(1)
        more = (a > b).sum(1)
        j = joint_similarity(more, REGISTERS - more - same, same, float(n[i]), n[right].astype(float))
        small, large = np.minimum(n[i], n[right]), np.maximum(n[i], n[right])
        out[k] = (j >= floor_of(percent)) & (100 * small >= percent * large)
    return out


def candidate_forest(regs: np.ndarray, n: np.ndarray, percent: int, side: np.ndarray | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the candidates among the rows. With `side` (0 or 1),
    of those between the two sides."""
    count = len(n)
    forest = Forest(count)
    if side is not None:
        a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        for i in a:
            for j in b[_likely(regs, n, np.array([i]), b, percent)[0]]:
                forest.link(int(i), int(j))
        return forest.links
    # Leaders gather what is like them; then every cluster but the largest looks for links outside itself.
    rest, clusters = np.arange(count), []
    while len(rest):
        hit = _likely(regs, n, rest[:1], rest, percent)[0]
        hit[0] = True
        clusters.append(rest[hit])
        for j in rest[hit][1:]:
            forest.link(int(rest[0]), int(j))
        rest = rest[~hit]
    clusters.sort(key=len)
    done = np.zeros(count, bool)
    for own in clusters[:-1]:
        done[own] = True
        others = np.flatnonzero(~done)
        for i, row in zip(own, _likely(regs, n, own, others, percent), strict=True):
            for j in others[row]:
                forest.link(int(i), int(j))
    return forest.links


def links_within(ptr: np.ndarray, hashes: np.ndarray, percent: int, side: np.ndarray | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the pairs with 100 * intersection >= percent * union;
    with `side`, of those between the two sides. Sets are sorted hashes."""
    n = np.diff(ptr)
    count = len(n)
    owner = np.repeat(np.arange(count), n)
    _, ids, times = np.unique(hashes, return_inverse=True, return_counts=True)
    shared = times[ids] > 1
    owner, ids = owner[shared], ids[shared]
    _, ids = np.unique(ids, return_inverse=True)
    left = np.arange(count) if side is None else np.flatnonzero(side == 0)
    right = np.arange(count) if side is None else np.flatnonzero(side == 1)
    both = np.zeros((len(left), len(right)), np.float32)
    order = np.argsort(ids, kind="stable")
    owner, ids = owner[order], ids[order]
    width = max(256, min(8192, (1 << 22) // max(count, 1)))
    for a in range(0, int(ids[-1]) + 1 if len(ids) else 0, width):
        i, j = np.searchsorted(ids, (a, a + width))
        m = np.zeros((count, width), np.float32)
        m[owner[i:j], ids[i:j] - a] = 1
        both += m[left] @ m[right].T
    whole = both.astype(np.int64)
    ok = 100 * whole >= percent * (n[left][:, None] + n[right][None, :] - whole)
    forest = Forest(count)
    for i, j in zip(*np.nonzero(ok), strict=True):
        if left[i] != right[j]:
            forest.link(int(left[i]), int(right[j]))
    return forest.links


def _streamed(keys: int, solve, schema: str):
    """Feeds whole groups of rows, sorted by their first `keys` columns, to solve(list of rows)."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        group, last = [], None

        def out(found):
            cols = list(zip(*found, strict=True)) or [[]] * len(names)
            return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=names)

        for batch in batches:
            found = []
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if row[:keys] != last:
                    if len(group) > 1:
                        found += solve(group)
                    group, last = [], row[:keys]
                group.append(row[keys:])
            yield out(found)
        if len(group) > 1:
            yield out(solve(group))

    return run


def _paired(rows: DataFrame, key: str, counts: DataFrame, size: int) -> DataFrame:
    """Adds lo, hi and side: rows of keys with at most `size` rows form one group;
    those of larger keys are dealt to blocks, and each pair of blocks is a group."""
    blocks = F.ceil(F.col("of_key") / size).cast("int")
    rows = rows.join(counts, key).withColumn("blocks", blocks)
    rows = rows.withColumn("own", F.pmod(F.xxhash64("doc_id", F.lit(7)), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    lo, hi = F.least("own", "other"), F.greatest("own", "other")
    return rows.withColumns({"lo": lo, "hi": hi, "side": F.when(lo == hi, F.lit(-1)).otherwise((F.col("own") == hi).cast("int"))}).drop("of_key", "blocks", "own", "other")


def components(edges: DataFrame) -> DataFrame:
    """node, root (smallest node reachable) of all nodes of the edges (a, b), by
    alternating large and small stars until nothing changes."""
    edges = materialise(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())

    def mark(e: DataFrame):
        return tuple(e.select(F.count("*"), F.sum(F.xxhash64("a", "b") % (1 << 31))).first())

    before = mark(edges)
    while before[0]:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("m").alias("a"), "b").where("a < b").distinct()
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b")
        small = small.select("m", F.col("a").alias("b")).unionByName(small.select("m", "b")).select(F.col("m").alias("a"), "b").where("a < b").distinct()
        before_edges, edges = edges, materialise(small)
        drop(before_edges)
        after = mark(edges)
        if after == before:
            break
        before = after
    roots = edges.groupBy("b").agg(F.min("a").alias("root")).select(F.col("b").alias("node"), "root")
    return roots.unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct().join(roots.select("node"), "node", "left_anti"))


def classes(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD, block: int = BLOCK) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every document."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    mark = F.xxhash64("text")
    clash = docs.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min(mark).alias("low"), F.max(mark).alias("high"), F.count("*").alias("times")).where("low < high")
    if clash.isEmpty():
        return _classes(docs, percent, crowd, block)
    one = docs.join(clash.select("doc_id"), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    found = _classes(docs.join(clash.select("doc_id"), "doc_id", "left_anti").unionByName(one), percent, crowd, block)
    again = F.explode(F.array_repeat(F.lit(0), F.coalesce("times", F.lit(1)).cast("int")))
    return found.join(clash.select("doc_id", "times"), "doc_id", "left").withColumn("again", again).drop("times", "again")


def _classes(docs: DataFrame, percent: int, crowd: int, block: int) -> DataFrame:
    sketches = materialise(_sketches(docs))
    named = sketches.where((F.col("n") > 0) & F.col("doc_id").isNotNull())
    reps = named.groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("doc_id"), F.min("regs").alias("regs"))
    reps = materialise(reps)

    bands = _bands(reps)
    shared = bands.groupBy("bucket").agg(F.count("*").alias("of_key")).where("of_key > 1")
    members = _paired(bands, "bucket", shared, crowd).join(reps.select("doc_id", "n", "regs"), "doc_id")
    members = members.select("bucket", "lo", "hi", "side", "doc_id", "n", "regs")

    def guess(group):
        ids = [r[1] for r in group]
        regs = np.frombuffer(b"".join(r[3] for r in group), np.uint16).reshape(-1, REGISTERS)
        side = None if group[0][0] < 0 else np.array([r[0] for r in group])
        return [(ids[i], ids[j]) for i, j in candidate_forest(regs, np.array([r[2] for r in group]), percent, side)]

    edges = members.repartition("bucket", "lo", "hi").sortWithinPartitions("bucket", "lo", "hi", "doc_id").mapInArrow(_streamed(3, guess, "a bigint, b bigint"), "a bigint, b bigint")
    families = materialise(components(edges))

    sizes = families.groupBy("root").agg(F.count("*").alias("of_key"))
    parts = _paired(families.withColumnRenamed("node", "doc_id"), "root", sizes, block)
    texts = docs.join(families.select(F.col("node").alias("doc_id")), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    parts = parts.join(texts, "doc_id").select("root", "lo", "hi", "side", "doc_id", "text")

    def confirm(group):
        ids = [r[1] for r in group]
        raw = [r[2].encode() for r in group]
        data = np.frombuffer(b"".join(raw), np.uint8)
        ptr, hashes = shingle_sets(data, np.concatenate([[0], np.cumsum([len(x) for x in raw])]))
        side = None if group[0][0] < 0 else np.array([r[0] for r in group])
        return [(ids[i], ids[j]) for i, j in links_within(ptr, hashes, percent, side)]

    links = parts.repartition("root", "lo", "hi").sortWithinPartitions("root", "lo", "hi", "doc_id").mapInArrow(_streamed(3, confirm, "a bigint, b bigint"), "a bigint, b bigint")
    roots = components(links)

    labels = reps.select("f1", "f2", "n", F.col("doc_id").alias("node")).join(roots, "node", "left")
    labels = labels.select("f1", "f2", "n", F.coalesce("root", "node").alias("root"))
    out = sketches.join(labels, ["f1", "f2", "n"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
    return out.select(
        "doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept")
    )


def merge_sketches(sketches: list[np.ndarray]) -> np.ndarray:
    """Registers of the union of any number of sketches."""
    return np.maximum.reduce(sketches)


def op1_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(documents(spark, sf_dir))


QUERIES = {"op1_minhash_near_dedup": op1_minhash_near_dedup}


def class_sql(source: str, percent: int) -> str:
    """CTE bodies ending in cls (doc_id, n_shingles, component_id) of `source`; the first must follow WITH RECURSIVE."""
    return f"""
cw as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') w from {source}),
csh as (select distinct doc_id, array_to_string(w[i:i + {SHINGLE - 1}], ' ') k
  from (select doc_id, w, unnest(range(1, greatest(len(w) - {SHINGLE - 2}, least(len(w), 1) + 1))) i from cw)),
cn as (select doc_id, count(*) n from csh group by doc_id),
cpair as (select a.doc_id x, b.doc_id y, count(*) c from csh a join csh b on a.k = b.k and a.doc_id < b.doc_id group by all),
clink as (select x, y from cpair join cn p on p.doc_id = x join cn q on q.doc_id = y where 100 * c >= {percent} * (p.n + q.n - c)),
cedge as (select x, y from clink union all select y, x from clink),
creach as (select x, y from cedge union select r.x, e.y from creach r join cedge e on e.x = r.y),
cls as (select d.doc_id, coalesce(cn.n, 0)::bigint n_shingles, least(d.doc_id, coalesce(m.y, d.doc_id)) component_id
  from {source} d left join cn on cn.doc_id = d.doc_id left join (select x, min(y) y from creach group by x) m on m.x = d.doc_id)"""


ORACLE_SQL = {"op1_minhash_near_dedup": f"with recursive {class_sql('documents', PERCENT)} select *, doc_id = component_id kept from cls"}
