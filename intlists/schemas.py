"""Fixed schemas and constants that every module agrees on."""

from __future__ import annotations

#: Integers of a block, the unit of access.
BLOCK = 256
#: Largest value in 32-bit mode.
TOP32 = (1 << 32) - 1

POSTINGS = "list_id bigint, d bigint, f bigint"
STREAM = "stream string, list_id bigint, pos bigint, d bigint, v bigint"
BLOCKS = "stream string, list_id bigint, block_no bigint, n int, base bigint, last bigint, vals array<bigint>"
TARGETS = "stream string, len int, target array<bigint>, freq bigint"
CODEBOOK = "stream string, context int, b int, width int, code int, kind string, len int, target array<bigint>"
ENCODED = "stream string, list_id bigint, block_no bigint, n int, base bigint, last bigint, selector int, codec string, codes int, units int, nbytes bigint, payload binary"
MEASURES = "workload string, stream string, codec string, metric string, value double"


def names(schema: str) -> list[str]:
    return [c.split()[0] for c in schema.replace("array<bigint>", "array").split(", ")]
