"""Numbers and running sums over a whole table, without a window that holds it.

Rows are dealt out by ranges of the order and written with the number of their
range; windows run inside ranges, and a table of one row a range holds what each
starts from. The order's columns must tell rows apart, so that equal values of
the first ones don't come together in one range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from intlists.sources.store import written


def running(rows: DataFrame, order: list[str], value=None, name: str = "ord") -> DataFrame:
    """Adds the running sum of `value`, this row included; of 1 if there is none: numbers from 1."""
    cols = [F.col(c) if isinstance(c, str) else c for c in order]
    value = F.lit(1) if value is None else value
    ranged = written(rows.repartitionByRange(*cols).withColumn("range_no", F.spark_partition_id()).withColumn("range_value", value.cast("bigint")))
    before = Window.orderBy("range_no").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    heads = ranged.groupBy("range_no").agg(F.sum("range_value").alias("range_sum"))
    heads = heads.select("range_no", F.coalesce(F.sum("range_sum").over(before), F.lit(0)).alias("skip"))
    own = F.sum("range_value").over(Window.partitionBy("range_no").orderBy(*cols).rowsBetween(Window.unboundedPreceding, 0))
    found = ranged.withColumn("own_sum", own).join(heads, "range_no")
    return found.withColumn(name, F.col("skip") + F.col("own_sum")).drop("range_no", "range_value", "skip", "own_sum")


def in_groups(rows: DataFrame, groups: list[str], order: list[str]) -> DataFrame:
    """Adds rank (from 1) within groups and the group's size; a group may be of any size."""
    found = running(rows, [*groups, *order], name="whole_rank")
    heads = found.groupBy(*groups).agg(F.min("whole_rank").alias("first_rank"), F.count("*").alias("size"))
    return found.join(heads, groups).withColumn("rank", F.col("whole_rank") - F.col("first_rank") + 1).drop("whole_rank", "first_rank")
