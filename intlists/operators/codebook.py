"""Codebooks: exceptions first (escapes, runs of ones), then targets in score order."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.operators.context import ALL  # noqa: F401  (one name for "no contexts")
from intlists.schemas import BLOCK, CODEBOOK


def n_escapes(b: int, value_bits: int = 32) -> int:
    """Patch widths of b, 2b, ... bits until every value fits."""
    return -(-value_bits // b)


def run_lengths(size: int, width: int) -> list[int]:
    """Runs of ones with a code of their own: the block, its half, ... down to twice the width."""
    out = []
    while size >= 2 * width:
        out.append(size)
        size //= 2
    return out


def reserved(b: int, width: int, size: int = BLOCK, value_bits: int = 32) -> int:
    return n_escapes(b, value_bits) + len(run_lengths(size, width))


def capacity(b: int, width: int, size: int = BLOCK, value_bits: int = 32) -> int:
    """Codes left for targets."""
    return (1 << b) - reserved(b, width, size, value_bits)


@dataclass
class Book:
    """A codebook as kernels use it. code = escapes, then runs, then targets."""

    b: int
    width: int
    size: int
    targets: list[tuple[int, ...]]
    value_bits: int = 32
    escapes: int | None = None
    runs: list[int] | None = None
    _match: dict = field(default_factory=dict, repr=False)

    def __post_init__(self):
        if self.escapes is None:
            self.escapes = n_escapes(self.b, self.value_bits)
        if self.runs is None:
            self.runs = run_lengths(self.size, self.width)

    @property
    def first_target(self) -> int:
        return self.escapes + len(self.runs)

    def __len__(self) -> int:
        return self.first_target + len(self.targets)

    def lengths(self) -> np.ndarray:
        """Integers that a code stands for; patch units for escapes."""
        return np.array([*range(1, self.escapes + 1), *self.runs, *map(len, self.targets)], np.int64)

    def prefix(self, b: int) -> Book:
        """The book of narrower codes that shares the order of targets. Escapes differ
        in number, so codes do; the targets need no memory of their own."""
        return Book(b, self.width, self.size, self.targets[: capacity(b, self.width, self.size, self.value_bits)], self.value_bits)

    def rows(self, stream: str, context: int = -1) -> list[tuple]:
        out = [(stream, context, self.b, self.width, k, "escape", k + 1, None) for k in range(self.escapes)]
        out += [(stream, context, self.b, self.width, self.escapes + i, "run", n, None) for i, n in enumerate(self.runs)]
        return out + [(stream, context, self.b, self.width, self.first_target + i, "target", len(t), list(t)) for i, t in enumerate(self.targets)]


def assemble(chosen: DataFrame, b: int, width: int, size: int = BLOCK, value_bits: int = 32, by: list[str] | None = None) -> DataFrame:
    """Codebook rows from ranked targets (by, rank, len, target): exceptions are
    literal rows, targets follow by rank."""
    by = ["stream"] if by is None else by
    spark = chosen.sparkSession
    first = reserved(b, width, size, value_bits)
    literal = [(k, "escape", k + 1) for k in range(n_escapes(b, value_bits))]
    literal += [(len(literal) + i, "run", n) for i, n in enumerate(run_lengths(size, width))]
    fixed = chosen.select(*by).distinct().crossJoin(F.broadcast(spark.createDataFrame(literal, "code int, kind string, len int")))
    fixed = fixed.withColumn("target", F.lit(None).cast("array<bigint>"))
    own = chosen.where(F.col("rank") <= capacity(b, width, size, value_bits)).select(
        *by, (F.col("rank") - 1 + first).cast("int").alias("code"), F.lit("target").alias("kind"), F.col("len").cast("int").alias("len"), "target"
    )
    rows = fixed.unionByName(own)
    context = F.col("context") if "context" in by else F.lit(-1).alias("context")
    return rows.select("stream", context, F.lit(b).alias("b"), F.lit(width).alias("width"), "code", "kind", "len", "target")


def books(rows: DataFrame, size: int = BLOCK, value_bits: int = 32) -> dict[tuple[str, int], Book]:
    """(stream, context) -> Book from codebook rows. At most 2^b rows a book come to the driver."""
    out: dict[tuple[str, int], Book] = {}
    found = rows.where("kind = 'target' or code = 0").select("stream", "context", "b", "width", "code", "target").toArrow().sort_by("code").to_pylist()
    for r in found:
        book = out.setdefault((r["stream"], r["context"]), Book(r["b"], r["width"], size, [], value_bits))
        if r["target"]:
            book.targets.append(tuple(r["target"]))
    return out


def to_frame(spark: SparkSession, made: dict[tuple[str, int], Book]) -> DataFrame:
    rows = [r for (stream, context), book in sorted(made.items()) for r in book.rows(stream, context)]
    return spark.createDataFrame(rows, CODEBOOK)


def prefix(rows: DataFrame, b: int, width: int, size: int = BLOCK, value_bits: int = 32) -> DataFrame:
    """Codebook rows of narrower codes, by filter and renumbering."""
    ranked = rows.where("kind = 'target'").withColumn("rank", F.col("code") - F.min("code").over(Window.partitionBy("stream", "context")) + 1)
    return assemble(ranked.select("stream", "context", "rank", "len", "target"), b, width, size, value_bits, ["stream", "context"])
