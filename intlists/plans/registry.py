"""All queries outside the llm subpackage."""

from __future__ import annotations

from importlib import import_module

MODULES = ("method_queries", "workloads", "relational", "streams")


def _all(name: str) -> dict:
    out: dict = {}
    for m in MODULES:
        out |= getattr(import_module(f"intlists.plans.{m}"), name)
    return out


def queries() -> dict:
    return _all("QUERIES")


def oracle_sql() -> dict[str, str]:
    return _all("ORACLE_SQL")


def flagship(spark, sf_dir):
    from intlists.plans import workloads

    return workloads.codec_sizes(spark, sf_dir, "Q", 64)
