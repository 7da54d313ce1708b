"""Helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
#: The ASCII white space that separates words in most operators: space and \t to \r.
SPACES = " \t\n\x0b\x0c\r"
WORD_PATTERN = r"[^\x20\x09-\x0D]+"


def quoted(name: str) -> str:
    """A column's name for places that would read a dot or a space in it otherwise."""
    return "`" + name.replace("`", "``") + "`"


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only, whatever the locale."""
    return F.translate(c, UPPER, LOWER)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a session whose tasks run in the
    driver's own process may go without one; it gets a folder of this machine."""
    jsc = spark.sparkContext._jsc.sc()
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and jsc.getCheckpointDir().isDefined():
        found = jsc.getCheckpointDir().get()
    if not found:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="intlists-checkpoint-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def materialise(df: DataFrame) -> DataFrame:
    """Write `df` as Parquet to the shared folder and read it back: lineage ends
    there, a lost executor loses nothing, and later readers prune columns."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    out = spark.read.schema(schema).parquet(path)
    out._table_path = path
    return out


def drop(*frames: DataFrame) -> None:
    """Deletes the files of materialised frames that nothing will read again."""
    for df in frames:
        path = vars(df).get("_table_path")
        if path:
            where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


#: Most rows of one Arrow batch, where the session has Spark's own default.
BATCH_ROWS = 1000


def bounded_batches(spark: SparkSession) -> None:
    """Smaller Arrow batches than Spark's default of 10,000 rows, which can hold many
    long texts on both sides of the pipe. A session's own setting is kept."""
    if spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == "10000":
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift, multiply), bijective on uint64."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Powers:
    """base^i and base^-i modulo 2^64 for as many i as were asked for."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = 1 << (n - 1).bit_length()
            for name, b in (("up", self.base), ("down", self.inverse)):
                a = np.full(size, b, np.uint64)
                a[0] = 1
                setattr(self, name, np.multiply.accumulate(a))
        return self.up[:n], self.down[:n]


POWERS_A = Powers(0x9E3779B97F4A7C15 | 1)
POWERS_B = Powers(0xD6E8FEB86659FD93 | 1)


def range_hashes(values: np.ndarray, start: np.ndarray, end: np.ndarray, powers: Powers) -> np.ndarray:
    """Polynomial hashes modulo 2^64 of values[start:end], one for each pair,
    independent of where the range lies. `values` are uint64."""
    n = len(values) + 1
    up, down = powers.get(n)
    total = np.zeros(n, np.uint64)
    np.cumsum(values * up[: n - 1], out=total[1:])
    out = total[end] - total[start]
    out *= down[start]
    return mix64(out)


def text_chunks(column, budget: int = 1 << 18):
    """Cuts a pyarrow string array into runs of whole texts of about `budget`
    bytes (one longer text makes a run of its own).

    Yields (first row, data uint8, offsets int64 from 0). Null texts are empty.
    """
    import pyarrow as pa

    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return
    if column.null_count:
        column = column.fill_null("")
    _, ob, db = column.buffers()
    offs = np.frombuffer(ob, np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(db, np.uint8) if db is not None and db.size else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + budget, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


_SPACE_TABLE = np.ones(256, bool)
_SPACE_TABLE[[ord(c) for c in SPACES]] = False
#: Bytes of [0-9a-z] and of every character beyond ASCII.
_ALNUM_TABLE = np.zeros(256, bool)
_ALNUM_TABLE[48:58] = _ALNUM_TABLE[97:123] = _ALNUM_TABLE[128:] = True
_LOWER_TABLE = np.arange(256, dtype=np.uint8)
_LOWER_TABLE[65:91] += 32


def words_of(data: np.ndarray, offs: np.ndarray, alnum: bool = False):
    """Byte starts and ends of the words of a run of texts, and the index of the
    first word of each text (n + 1 values). Words never cross texts."""
    is_word = (_ALNUM_TABLE if alnum else _SPACE_TABLE)[data]
    n = len(data)
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    flag = np.zeros(n + 2, bool)
    flag[1 : n + 1] = is_word
    starts = np.flatnonzero(flag[1 : n + 1] & (~flag[:n] | edge[:n]))
    ends = np.flatnonzero(flag[1 : n + 1] & (~flag[2:] | edge[1 : n + 1])) + 1
    return starts, ends, np.searchsorted(starts, offs)


def lowered(data: np.ndarray) -> np.ndarray:
    return _LOWER_TABLE[data]


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, powers: Powers = POWERS_A) -> np.ndarray:
    return range_hashes(data.astype(np.uint64) + np.uint64(1), starts, ends, powers)


def signed(a: np.ndarray) -> np.ndarray:
    return a.view(np.int64)
