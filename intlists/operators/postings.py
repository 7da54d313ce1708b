"""Postings from documents and tables; gaps and their inverse."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Letters and digits of any script.
WORD = r"[\p{L}\p{N}]+"
#: Documents of one bucket when long lists are split.
BUCKET = 1 << 20


def build(docs: DataFrame, id_col: str, text_col: str, order: DataFrame | None = None, strip_tags: bool = False) -> DataFrame:
    """term, d, f: documents are numbered from 1 by id, or by order (id_col, ord)."""
    text = F.regexp_replace(text_col, "<[^>]*>", " ") if strip_tags else F.col(text_col)
    number = F.col(id_col) + 1 if order is None else F.col("ord")
    rows = docs.select(id_col, text_col) if order is None else docs.select(id_col, text_col).join(order.select(id_col, "ord"), id_col)
    words = rows.select(number.cast("bigint").alias("d"), F.explode(F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))).alias("term"))
    return words.groupBy("term", "d").agg(F.count("*").alias("f"))


def from_pairs(rows: DataFrame, list_col, doc_col) -> DataFrame:
    """list_id, d, f: how often a list value meets a document value."""
    return rows.select(list_col.alias("list_id"), doc_col.cast("bigint").alias("d")).groupBy("list_id", "d").agg(F.count("*").alias("f"))


def with_list_id(postings: DataFrame) -> DataFrame:
    """list_id of a term: its 64-bit hash (`check_ids` tells whether that is unique)."""
    return postings.withColumn("list_id", F.xxhash64("term"))


def check_ids(postings: DataFrame) -> DataFrame:
    """list_ids that stand for more than one term: none, or the hash must change."""
    return postings.groupBy("list_id").agg(F.min("term").alias("a"), F.max("term").alias("b")).where("a <> b")


def to_gaps(postings: DataFrame, key: str = "list_id") -> DataFrame:
    """Adds gap: the first difference of d in its list, with a start of 0."""
    w = Window.partitionBy(key).orderBy("d")
    return postings.withColumn("gap", F.col("d") - F.lag("d", 1, 0).over(w))


def ranked(postings: DataFrame, key: str = "list_id", bucket: int = BUCKET) -> DataFrame:
    """Adds gap and rn (from 1) without ever gathering a list: windows run inside
    (list, d div bucket); what a bucket starts from comes from a small table of
    bucket counts and last documents."""
    rows = postings.withColumn("part", F.floor(F.col("d") / bucket))
    w = Window.partitionBy(key).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    heads = rows.groupBy(key, "part").agg(F.count("*").alias("m"), F.max("d").alias("top"))
    heads = heads.select(key, "part", F.coalesce(F.sum("m").over(w), F.lit(0)).alias("skip"), F.coalesce(F.max("top").over(w), F.lit(0)).alias("before"))
    own = Window.partitionBy(key, "part").orderBy("d")
    rows = rows.withColumns({"rn0": F.row_number().over(own), "prev": F.lag("d").over(own)}).join(heads, [key, "part"])
    return rows.select(*postings.columns, (F.col("d") - F.coalesce("prev", "before")).alias("gap"), (F.col("skip") + F.col("rn0")).alias("rn"))


def from_gaps(gapped: DataFrame, key: str = "list_id", pos: str = "d") -> DataFrame:
    """Inverse of to_gaps: running sums in order of `pos`."""
    w = Window.partitionBy(key).orderBy(pos).rowsBetween(Window.unboundedPreceding, 0)
    return gapped.withColumn("restored", F.sum("gap").over(w))


def reject_invalid(postings: DataFrame, top: int = (1 << 32) - 1) -> DataFrame:
    """Rows that no codec takes: values outside 1 .. top, nulls, repeated documents."""
    bad = F.col("d").isNull() | F.col("f").isNull() | (F.col("d") < 1) | (F.col("f") < 1) | (F.col("d") > top) | (F.col("f") > top)
    twice = postings.groupBy("list_id", "d").agg(F.count("*").alias("n")).where("n > 1").select("list_id", "d", F.lit(None).cast("bigint").alias("f"))
    return postings.where(bad).select("list_id", "d", "f").unionByName(twice)
