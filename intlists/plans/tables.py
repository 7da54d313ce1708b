"""Integer lists from the given tables, and the same as DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.operators import postings as P
from intlists.operators.ordering import running


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark, sf_dir) -> DataFrame:
    """term, d, f"""
    return P.build(table(spark, sf_dir, "documents"), "doc_id", "text")


def pages(spark, sf_dir) -> DataFrame:
    return P.build(table(spark, sf_dir, "pages"), "page_id", "html", strip_tags=True)


def turns(spark, sf_dir) -> DataFrame:
    """Turns are numbered from 1 in order of conversation and turn."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "text")
    order = running(rows.select("conv_id", "turn").distinct(), ["conv_id", "turn"]).select("conv_id", "turn", (F.col("ord") - 1).alias("ord"))
    return P.build(rows.join(order, ["conv_id", "turn"]).select("ord", "text"), "ord", "text")


def news(spark, sf_dir) -> DataFrame:
    """term, d, f of the second collection: English documents and, behind the largest of
    their numbers, all turns."""
    docs = table(spark, sf_dir, "documents").where("lang = 'en'")
    own = P.build(docs, "doc_id", "text")
    top = docs.agg(F.coalesce(F.max("doc_id") + 1, F.lit(0))).first()[0]
    return own.unionByName(turns(spark, sf_dir).withColumn("d", F.col("d") + F.lit(top)))


def quantities(spark, sf_dir) -> DataFrame:
    """list_id, d, f"""
    return P.from_pairs(table(spark, sf_dir, "lineitem"), F.col("l_quantity").cast("bigint"), F.col("l_orderkey") + 1)


def suppliers(spark, sf_dir) -> DataFrame:
    return P.from_pairs(table(spark, sf_dir, "lineitem"), F.col("l_suppkey"), F.col("l_orderkey") + 1)


def priorities(spark, sf_dir) -> DataFrame:
    return P.from_pairs(table(spark, sf_dir, "orders"), F.substring("o_orderpriority", 1, 1).cast("bigint"), F.col("o_orderkey") + 1)


def event_types(spark, sf_dir) -> DataFrame:
    rows = table(spark, sf_dir, "events").select("event_type", "ts")
    kinds = running(rows.select("event_type").distinct(), ["event_type"], name="list_id")
    minute = F.expr("timestampdiff(MINUTE, timestamp_ntz'2024-01-01 00:00:00', ts)") + 1
    return P.from_pairs(rows.join(kinds, "event_type"), F.col("list_id"), minute)


def parts(spark, sf_dir) -> DataFrame:
    return P.from_pairs(table(spark, sf_dir, "lineitem"), F.col("l_partkey"), F.col("l_orderkey") + 1)


def event_times(spark, sf_dir) -> DataFrame:
    """Documents are microseconds since 1970, too large for 32 bits."""
    rows = table(spark, sf_dir, "events").select((F.col("user_id") % 7).alias("list_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("d"))
    return rows.groupBy("list_id", "d").agg(F.count("*").alias("f"))


LISTS = {"Q": quantities, "S": suppliers, "O": priorities, "E": event_types, "P": parts, "W": event_times}

_WORDS = "regexp_extract_all(lower({0}), '[\\p{{L}}\\p{{N}}]+')"
TERMS_SQL = {
    "T": f"select term, d, count(*) f from (select doc_id + 1 d, unnest({_WORDS.format('text')}) term from documents) group by term, d",
    "pages": "select term, d, count(*) f from (select page_id + 1 d, unnest(" + _WORDS.format("regexp_replace(html, '<[^>]*>', ' ', 'g')") + ") term from pages) group by term, d",
    "turns": f"select term, d, count(*) f from (select d, unnest({_WORDS.format('text')}) term from (select text, dense_rank() over (order by conv_id, turn) d from conversations)) group by term, d",
}
TERMS_SQL["news"] = f"""select term, d, count(*) f from (select doc_id + 1 d, unnest({_WORDS.format('text')}) term from documents where lang = 'en'
union all select d, unnest({_WORDS.format('text')}) from (select text, dense_rank() over (order by conv_id, turn) + (select coalesce(max(doc_id) + 1, 0) from documents where lang = 'en') d from conversations)) group by term, d"""
LISTS_SQL = {
    "Q": "select l_quantity::bigint list_id, l_orderkey + 1 d, count(*) f from lineitem group by 1, 2",
    "S": "select l_suppkey list_id, l_orderkey + 1 d, count(*) f from lineitem group by 1, 2",
    "O": "select substr(o_orderpriority, 1, 1)::bigint list_id, o_orderkey + 1 d, count(*) f from orders group by 1, 2",
    "E": "select list_id, date_diff('minute', timestamp '2024-01-01', ts) + 1 d, count(*) f from (select ts, dense_rank() over (order by event_type) list_id from events) group by 1, 2",
    "W": "select user_id % 7 list_id, epoch_us(ts) d, count(*) f from events group by 1, 2",
    "P": "select l_partkey list_id, l_orderkey + 1 d, count(*) f from lineitem group by 1, 2",
}


def ranked_sql(name: str) -> str:
    """CTE body g: list_id, d, f, gap, rn."""
    return f"""p as ({LISTS_SQL[name]}),
g as (select list_id, d, f, d - lag(d, 1, 0) over w gap, row_number() over w rn from p window w as (partition by list_id order by d))"""


def blocks_sql(name: str, size: int) -> str:
    """CTE bodies ending in b: stream, list_id, block_no, n, base, last, vals (all blocks)."""
    return ranked_sql(name) + f""",
b0 as (select list_id, (rn - 1) // {size} block_no, count(*) n, list(gap order by rn) gs, list(f order by rn) fs, min(d - gap) base, max(d) last from g group by 1, 2),
b as (select 'docids' stream, list_id, block_no, n, base, last, gs vals from b0 union all select 'freqs', list_id, block_no, n, base, last, fs from b0)"""


def targets_sql(name: str, size: int, width: int, period="exhaustive") -> str:
    """CTE bodies ending in c: stream, len, target, freq."""
    lengths = [1 << k for k in range(width.bit_length())]
    if period == "exhaustive":
        step, weight, rows = "len", "1", f"b where n = {size}"
    elif period <= size:
        step, weight, rows = str(period), f"{period} // len", f"b where n = {size}"
    else:
        step, weight = str(size), f"{period} // len"
        rows = f"(select * from b where n = {size} qualify (row_number() over (partition by stream order by list_id, block_no) - 1) % {period // size} = 0)"
    return blocks_sql(name, size) + f""",
tl as (select stream, vals, unnest({lengths}) len from {rows}),
ti as (select stream, vals, len, unnest(range(0, {size} - len + 1, {step})) i from tl),
c as (select stream, len, vals[i + 1:i + len] target, sum({weight})::bigint freq from ti group by 1, 2, 3)"""


ORDER_SQL = {"frequency": "freq desc, len desc, target", "volume": "len * freq desc, freq desc, target"}


def text(col: str) -> str:
    return f"array_to_string({col}, ',')"
