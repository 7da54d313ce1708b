"""Stored indexes of the given tables, built on first use of a session and read by queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.operators import index as I
from intlists.operators import postings as P
from intlists.plans import tables as T
from intlists.sources import store

_built: dict[tuple, str] = {}


def _path(spark: SparkSession, sf_dir: str, name: str, make) -> str:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _built:
        path = store.fresh_path(spark, "index")
        make(path)
        _built[key] = path
    return _built[key]


def of_text(spark: SparkSession, sf_dir: str, size: int = 64) -> I.Index:
    """Terms of `documents`, with their vocabulary and the lengths of documents."""

    def make(path: str) -> None:
        rows = store.written(P.with_list_id(T.documents(spark, sf_dir)))
        index = I.build(rows.select("list_id", "d", "f"), I.Params(size=size))
        I.write(index, path, terms=rows, documents=T.table(spark, sf_dir, "documents").count())
        rows.groupBy("d").agg(F.sum("f").alias("length")).write.parquet(f"{path}/lengths")
        store.drop(rows, index.cut)

    return I.read(spark, _path(spark, sf_dir, f"text{size}", make))


def lengths(index: I.Index) -> DataFrame:
    return I.table(index, "lengths")


def of_lists(spark: SparkSession, sf_dir: str, name: str) -> I.Index:
    """Lists of tables.LISTS."""

    def make(path: str) -> None:
        index = I.build(T.LISTS[name](spark, sf_dir), I.Params())
        I.write(index, path)
        store.drop(index.cut)

    return I.read(spark, _path(spark, sf_dir, name, make))
