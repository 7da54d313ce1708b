"""Byte-level BPE encoding and decoding with the tiktoken library.

The rank file is local (a parameter) and loaded once a worker. Texts longer
than SPLIT_CHARS are cut where the regex pre-splitter must cut too (in front of
a space that follows a letter, digit or mark and is followed by a letter), so
that the pieces encode as the whole would and one call stays small; a text
without such a place is encoded whole. Decoding joins the raw bytes of the ids.

Null and empty texts have 0 tokens and the hashes of the empty string. Repeated
rows give repeated results; an empty table gives an empty one. Only the id and
text columns are read, so further columns can't clash.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import documents

SPLIT_CHARS = 1 << 16
#: A letter or digit, then the cut, then one space and a letter: the pattern ends a match there whatever stands around.
_SAFE = re.compile(r"(?<=[^\W_])(?= [^\W\d_])")


@lru_cache(maxsize=4)
def encoding(path: str, pattern: str):
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("local-ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def safe_pieces(text: str, size: int = SPLIT_CHARS) -> Iterator[str]:
    """The text in pieces of about `size` characters, cut at safe places only."""
    at = 0
    while len(text) - at > size:
        m = _SAFE.search(text, at + size)
        if not m:
            break
        yield text[at : m.start()]
        at = m.start()
    yield text[at:]


def encode_text(enc, text: str) -> list[int]:
    if len(text) <= SPLIT_CHARS:
        return enc.encode_ordinary(text)
    return [i for piece in safe_pieces(text) for i in enc.encode_ordinary(piece)]


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, if asked for, the ids themselves."""
    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * ids

    def run(batches):
        enc = encoding(path, pattern)
        for batch in batches:
            out = [[], [], [], [], []]
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                found = encode_text(enc, text.as_py() or "")
                out[0].append(key)
                out[1].append(len(found))
                out[2].append(hashlib.sha256(" ".join(map(str, found)).encode()).hexdigest())
                out[3].append(hashlib.sha256(enc.decode_bytes(found)).hexdigest())
                if ids:
                    out[4].append(found)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.int32())]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"]
            n = 4 + ids
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out[:n], kinds[:n], strict=True)], names=names[:n])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, schema)


def decode(encoded: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id and the raw bytes that the ids stand for."""

    def run(batches):
        enc = encoding(path, pattern)
        for batch in batches:
            raw = [enc.decode_bytes(x or []) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(raw, pa.binary())], names=["doc_id", "raw"])

    return encoded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id bigint, raw binary")


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from intlists import _tokenizer_assets as tokenizers

    return encode(documents(spark, sf_dir), tokenizers.path("byte_bpe_50k.tiktoken"), tokenizers.PATTERN, ids=False)


QUERIES = {"op10_byte_bpe": op10_byte_bpe}
ORACLE_SQL: dict[str, str] = {}
