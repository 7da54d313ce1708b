"""A training corpus from raw documents: classify, filter, deduplicate, pack.

Each stage is a function (spark, docs, sf_dir) -> DataFrame; `run` writes its
result as Parquet to the shared folder and rereads it as the next stage's docs.
What a stage has read is deleted when the next one has been written.

Null and empty texts, rows without a doc_id, repeated rows, empty tables and
further columns of any name are input like any other; each stage says below what
it makes of them. All stages but the last return the columns of their input.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.llm import neardup, packing, quality_fm, quality_rules, recompression
from intlists.llm.common import bounded_batches, documents, drop, materialise, quoted

#: Similarity of five-word shingle sets from which documents are near duplicates.
NEAR_PERCENT = 80


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorisation machine does not reject. Null and empty texts are
    scored as texts without words; rows without a doc_id are scored, never learnt from;
    repeated rows go or stay together. Without labels of both kinds, all score 0.5 and stay."""
    bounded_batches(spark)
    model = quality_fm.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality_fm.kept_documents(docs, model)


def filter_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects. Null and empty texts have too few words and
    go; repeated rows go or stay together; a doc_id plays no part."""
    return quality_rules.kept_documents(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest doc_id of each group. Of the rows of one doc_id one stays,
    the one of the smallest text, if all of them are kept; rows without a doc_id and
    documents without words stay, the latter once a doc_id.

    Only doc_ids that go or that repeat are joined to the texts."""
    found = neardup.classes(docs, NEAR_PERCENT).where("doc_id is not null").groupBy("doc_id")
    found = found.agg(F.min("kept").alias("kept"), F.count("*").alias("times"))
    marks = materialise(found.where("not kept or times > 1"))
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), F.struct(*[F.col(quoted(c)) for c in docs.columns]).alias("own"))
    once = rows.join(marks, rows["id"] == marks["doc_id"], "left_anti")
    twice = rows.join(marks.where("kept"), rows["id"] == marks["doc_id"]).select("id", "own")
    first = Window.partitionBy("id").orderBy(F.col("own.text").asc_nulls_first(), F.xxhash64("own"))
    twice = twice.withColumn("place", F.row_number().over(first)).where("place = 1")
    return once.select("own").unionByName(twice.select("own")).select("own.*")


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the words of 50-word windows of smaller documents. What loses
    nothing keeps its text as it is, null texts become empty; rows of one doc_id don't
    touch each other, rows without one stay as they are."""
    rest = tuple(c for c in docs.columns if c not in ("doc_id", "text", "n_chars"))
    found = recompression.remove(docs, columns=rest, verbatim=True)
    own = {"doc_id": F.col("doc_id"), "text": F.col("kept"), "n_chars": F.length("kept").cast("long")}
    return found.select(*[own.get(c, F.col(quoted(f"own_{c}"))).alias(c) for c in docs.columns])


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of all texts. Null and empty texts are the end mark alone; each row
    is packed, repeated ones as often as they occur, rows without a doc_id with none."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality_classifier", classify),
    ("quality_rules", filter_rules),
    ("near_dedup", drop_near_duplicates),
    ("substring_dedup", drop_repeated_passages),
    ("best_fit_packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for _, stage in STAGES[:-1]:
        before, docs = docs, materialise(stage(spark, docs, sf_dir))
        drop(before)  # the input itself has no path of ours and stays
    return STAGES[-1][1](spark, docs, sf_dir)


#: The classifier is trained, so SQL can't express the result.
ORACLE_SQL = None
