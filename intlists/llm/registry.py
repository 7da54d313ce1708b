"""All queries of the subpackage and their DuckDB SQL."""

from __future__ import annotations

from importlib import import_module

MODULES = ("neardup", "topk", "packing", "quality_rules", "suffix_array", "recompression", "license_scan", "url_filters", "quality_fm", "bpe")


def _all(name: str) -> dict:
    out: dict = {}
    for m in MODULES:
        out |= getattr(import_module(f"intlists.llm.{m}"), name)
    return out


def queries() -> dict:
    return _all("QUERIES")


def oracle_sql() -> dict[str, str]:
    return _all("ORACLE_SQL")
