"""Codecs as Arrow-batched functions, and tiles as a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf

from intlists.baselines import registry


def encoder(name: str):
    """array<bigint> -> binary"""
    codec = registry.CODECS[name]

    @pandas_udf("binary")
    def encode(vals: pd.Series) -> pd.Series:
        return vals.map(lambda v: codec.encode(np.asarray(v, np.int64)))

    return encode


def decoder(name: str):
    """binary, count -> array<bigint>"""
    codec = registry.CODECS[name]

    @pandas_udf("array<bigint>")
    def decode(raw: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([codec.decode(r, int(k)) for r, k in zip(raw, n, strict=True)])

    return decode


@udtf(returnType="pos int, target string")
class Tiles:
    """Whole tiles of a block, as text."""

    def eval(self, vals: list, length: int):
        for i in range(0, len(vals) - length + 1, length):
            yield i, ",".join(map(str, vals[i : i + length]))


@udtf(returnType="d bigint, f bigint")
class Postings:
    """Documents and frequencies of a block from its two byte-varint payloads."""

    def eval(self, base: int, docids: bytes, freqs: bytes):
        from intlists.baselines.common import varbyte_values

        gaps, counts = (varbyte_values(np.frombuffer(x, np.uint8))[0] for x in (docids, freqs))
        yield from zip((np.cumsum(gaps) + base).tolist(), counts.tolist(), strict=True)


def bit_histogram(rows, value: str, by: list[str]):
    """by, bits, n: how many values have so many bits. A histogram of 65 counts is made
    of each Arrow batch and group; these are small, add up, and are what is shuffled."""
    import pyarrow as pa
    from pyspark.sql import functions as F

    from intlists.baselines.common import bit_lengths

    kinds = dict(rows.dtypes)

    def run(batches):
        for batch in batches:
            table = pa.Table.from_batches([batch]).set_column(len(by), "bits", pa.array(bit_lengths(np.asarray(batch.column(len(by))))))
            counts = table.group_by([*by, "bits"]).aggregate([([], "count_all")]).rename_columns([*by, "bits", "n"])
            yield from counts.to_batches()

    schema = "".join(f"{c} {kinds[c]}, " for c in by) + "bits bigint, n bigint"
    return rows.select(*by, value).mapInArrow(run, schema).groupBy(*by, "bits").agg(F.sum("n").alias("n"))


@pandas_udf("bigint")
def widest(vals: pd.Series) -> int:
    """An aggregate: bits of the largest value of a group."""
    return int(vals.max()).bit_length() if len(vals) else 0


def packed_by_group(codebook):
    """stream, context, target, start: packed layouts, one Arrow group a book of at most 2^b rows."""
    import pyarrow as pa

    def run(table: pa.Table) -> pa.Table:
        from intlists.operators import layout as L
        from intlists.operators.codebook import Book

        rows = sorted((r for r in table.to_pylist() if r["kind"] == "target"), key=lambda r: r["code"])
        first = table.slice(0, 1).to_pylist()[0]
        lay = L.packed(Book(first["b"], first["width"], 256, [tuple(r["target"]) for r in rows]))
        kept: dict[int, list[int]] = {}
        for r, start in zip(rows, lay.starts.tolist(), strict=True):
            kept[start] = max(kept.get(start, []), r["target"], key=len)  # of those that share a place, the one that holds them
        n = len(kept)
        return pa.table({
            "stream": pa.array([first["stream"]] * n, pa.string()), "context": pa.array([first["context"]] * n, pa.int32()),
            "target": pa.array(list(kept.values()), pa.list_(pa.int64())), "start": pa.array(list(kept), pa.int64()),
        })

    return codebook.groupBy("stream", "context").applyInArrow(run, "stream string, context int, target array<bigint>, start bigint")
