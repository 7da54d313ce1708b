"""Relational operators, windows, functions and sources around the codec.

Most are one SQL text that Spark and DuckDB both run (join hints stand in
comments that DuckDB skips); where the dialects differ, Spark's side is a
DataFrame plan.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.plans.tables import table

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def run_sql(text: str, s: SparkSession, d: str) -> DataFrame:
    for name in TABLES:
        if name in text:
            table(s, d, name).createOrReplaceTempView(name)
    return s.sql(text)


def same(key: str, text: str) -> None:
    """One text for both engines."""
    QUERIES[key] = partial(run_sql, text)
    ORACLE_SQL[key] = text


def add(key: str, f, sql: str | None = None) -> None:
    QUERIES[key] = f
    if sql is not None:
        ORACLE_SQL[key] = sql


# --- projection and filter
same("rel_project_expr", "select l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) as net from lineitem")
same("rel_filter_and_or", "select l_orderkey, l_linenumber from lineitem where (l_quantity < 10 and l_discount > 0.05) or l_returnflag = 'R'")
same("rel_filter_in", "select o_orderkey from orders where o_orderstatus in ('F', 'P')")
same("rel_filter_like", "select p_partkey, p_type from part where p_type like '%A%' and p_name is not null")
same("rel_filter_null", "select doc_id from documents where lang is null or source is not null")
same("rel_between", "select l_orderkey, l_linenumber from lineitem where l_quantity between 10 and 12")
same("rel_case_when", "select o_orderkey, case when o_totalprice > 200000 then 'high' when o_totalprice > 50000 then 'mid' else 'low' end as band from orders")
same("rel_cast_try_cast", "select event_id, cast(value as bigint) as whole, try_cast(event_type as int) as none from events where value >= 0 and value = floor(value) or event_id < 50")
QUERIES["rel_cast_try_cast"] = lambda s, d: table(s, d, "events").select("event_id", F.floor("value").cast("bigint").alias("whole"), F.expr("try_cast(event_type as int)").alias("none"))
ORACLE_SQL["rel_cast_try_cast"] = "select event_id, floor(value)::bigint whole, try_cast(event_type as int) as none from events"
add("rel_filter_rlike", lambda s, d: table(s, d, "documents").where(F.col("text").rlike("(?i)licen[sc]e")).select("doc_id"), "select doc_id from documents where regexp_matches(text, '(?i)licen[sc]e')")

# --- joins
same("join_hash_inner", "select /*+ SHUFFLE_HASH(o) */ o_orderpriority, count(*) as n from lineitem join orders o on l_orderkey = o_orderkey group by o_orderpriority")
same("join_sortmerge", "select /*+ MERGE(o) */ l_orderkey, l_linenumber, o_custkey from lineitem join orders o on l_orderkey = o_orderkey where l_quantity > 45")
same("join_broadcast", "select /*+ BROADCAST(n) */ c_custkey, n_name from customer join nation n on c_nationkey = n_nationkey")
same("join_left", "select c_custkey, o_orderkey from customer left join orders on c_custkey = o_custkey and o_totalprice > 300000")
same("join_right", "select o_orderkey, c_custkey from customer right join orders on c_custkey = o_custkey and c_acctbal < 0")
same("join_full", "select c_custkey, s_suppkey from customer full join supplier on c_custkey = s_suppkey")
same("join_semi", "select doc_id from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id)")
same("join_anti", "select doc_id from documents d where not exists (select 1 from labels l where l.doc_id = d.doc_id)")
same("join_cross_dims", "select r_name, n_name from region cross join nation")
same("join_theta_nl", "select s_suppkey, count(*) as n from supplier join customer on s_acctbal < c_acctbal - 5000 group by s_suppkey")
same("join_multiway", """select r_name, count(*) as n, cast(sum(l_quantity) as bigint) as q from region join nation on r_regionkey = n_regionkey join customer on c_nationkey = n_nationkey
join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey group by r_name""")


def null_safe_pairs(s, d):
    """All labels, by doc_id and a nullable key."""
    a = table(s, d, "labels").select(F.col("doc_id").alias("i"), F.when(F.col("quality") == 1, F.col("toxic")).alias("k"))
    b = a.toDF("i2", "k2")
    return a.join(b, (F.col("i") == F.col("i2")) & F.col("k").eqNullSafe(F.col("k2"))).select("i", "i2", "k")


add("join_null_safe", null_safe_pairs,
    "with a as (select doc_id i, case when quality = 1 then toxic end k from labels) select a.i, b.i i2, a.k from a join a b on a.i = b.i and a.k is not distinct from b.k")


def range_join(s, d, width=1000):
    """Values in block ranges by equal buckets: both sides are dealt to buckets of
    `width`, so the join is an equi-join and nothing is compared with everything."""
    blocks = table(s, d, "orders").groupBy((F.col("o_orderkey") - F.col("o_orderkey") % 300).alias("lo")).agg(F.max("o_orderkey").alias("hi"))
    blocks = blocks.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    keys = table(s, d, "lineitem").where("l_quantity > 48").select("l_orderkey", "l_linenumber", F.floor(F.col("l_orderkey") / width).alias("bucket"))
    return keys.join(blocks, "bucket").where("l_orderkey between lo and hi").select("l_orderkey", "l_linenumber", "lo", "hi")


add("join_range", range_join, "with b as (select o_orderkey - o_orderkey % 300 lo, max(o_orderkey) hi from orders group by 1) select l_orderkey, l_linenumber, lo, hi from lineitem join b on l_orderkey between lo and hi where l_quantity > 48")


def asof_join(s, d):
    """The latest earlier click of the same user, by one union and one window."""
    e = table(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    last = F.last(F.when(F.col("event_type") == "click", F.struct("ts", "event_id")), ignorenulls=True)
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("c", last.over(w)).select("event_id", F.col("c.event_id").alias("click_id"))


add("join_asof", asof_join, """select e.event_id, (select arg_max(c.event_id, (c.ts, c.event_id)) from events c where c.user_id = e.user_id and c.event_type = 'click' and (c.ts, c.event_id) < (e.ts, e.event_id)) click_id from events e""")


def interval_join(s, d):
    """Pairs of one user's events within an hour, by hour buckets."""
    hour = F.expr("timestampdiff(HOUR, timestamp_ntz'2024-01-01 00:00:00', ts)")
    a = table(s, d, "events").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), hour.alias("h"))
    b = table(s, d, "events").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.explode(F.array(hour, hour - 1)).alias("h"))
    return a.join(b, ["user_id", "h"]).where("tb > ta and tb <= ta + interval 1 hour").select("a", "b")


add("join_interval", interval_join, "select x.event_id a, y.event_id b from events x join events y on x.user_id = y.user_id and y.ts > x.ts and y.ts <= x.ts + interval 1 hour")


def salted_join(s, d, salts=8):
    """A hot key dealt to `salts` parts on one side and copied on the other."""
    big = table(s, d, "documents").select("doc_id", "source").withColumn("salt", F.pmod("doc_id", F.lit(salts)))
    small = table(s, d, "documents").groupBy("source").agg(F.count("*").alias("n")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return big.join(small, ["source", "salt"]).select("doc_id", "n")


add("join_skew_salted", salted_join, "select doc_id, n from documents join (select source, count(*) n from documents group by 1) using (source)")
add("join_lateral_topn", lambda s, d: table(s, d, "orders").withColumn("k", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("k <= 2").select("o_custkey", "o_orderkey"),
    "select o_custkey, o_orderkey from (select distinct o_custkey from orders) c, lateral (select o_orderkey from orders o where o.o_custkey = c.o_custkey order by o_totalprice desc, o_orderkey limit 2)")

# --- aggregation
same("agg_hash", "select l_returnflag, l_linestatus, cast(sum(l_quantity) as bigint) as q, count(*) as n, round(avg(l_discount), 6) as a from lineitem group by l_returnflag, l_linestatus")
same("agg_distinct", "select user_id, count(distinct event_type) as n from events group by user_id")
same("agg_multi_distinct", "select count(distinct l_partkey) as p, count(distinct l_suppkey) as s, count(distinct l_orderkey) as o from lineitem")
same("agg_filter_clause", "select l_returnflag, count(*) filter (where l_quantity > 25) as big, count(*) as n from lineitem group by l_returnflag")
same("agg_grouping_sets", "select lang, source, count(*) as n from documents group by grouping sets ((lang, source), (lang), ())")
same("agg_cube", "select c_mktsegment, c_nationkey, count(*) as n from customer group by cube (c_mktsegment, c_nationkey)")
same("agg_rollup", "select c_nationkey, c_mktsegment, count(*) as n from customer group by rollup (c_nationkey, c_mktsegment)")
same("agg_having", "select o_custkey, count(*) as n from orders group by o_custkey having count(*) > 12")
same("agg_min_max_by", "select o_custkey, min_by(o_orderkey, o_totalprice) as lowest, max_by(o_orderkey, o_totalprice) as highest from orders group by o_custkey")
same("agg_bits", "select o_custkey, bit_and(o_orderkey) as a, bit_or(o_orderkey) as b, bit_xor(o_orderkey) as c from orders group by o_custkey")
same("agg_stat", "select l_returnflag, round(stddev_samp(l_quantity), 5) as s, round(corr(l_quantity, l_extendedprice), 5) as c from lineitem group by l_returnflag")
add("agg_sort", lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.concat_ws(",", F.array_sort(F.collect_list("o_orderkey")).cast("array<string>")).alias("keys")), "select o_custkey, string_agg(o_orderkey::varchar, ',' order by o_orderkey) keys from orders group by 1")
add("agg_collect_set", lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.size(F.collect_set("l_returnflag")).cast("bigint").alias("n")), "select l_suppkey, count(distinct l_returnflag) n from lineitem group by 1")
add("agg_listagg", lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, '|') within group (order by n_name)").alias("names")), "select n_regionkey, string_agg(n_name, '|' order by n_name) as names from nation group by 1")
add("agg_pivot", lambda s, d: table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count().na.fill(0), "select user_id, count(*) filter (event_type = 'click') click, count(*) filter (event_type = 'view') as view from events group by 1")
add("agg_percentile", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.expr("percentile(l_quantity, 0.5)"), 6).alias("p50"), F.round(F.expr("percentile(l_quantity, 0.9)"), 6).alias("p90")), "select l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) p50, round(quantile_cont(l_quantity, 0.9), 6) p90 from lineitem group by 1")
add("agg_bitmap", lambda s, d: table(s, d, "lineitem").select("l_suppkey").distinct().groupBy(F.expr("bitmap_bucket_number(l_suppkey)").alias("k")).agg(F.expr("bitmap_count(bitmap_construct_agg(bitmap_bit_position(l_suppkey)))").alias("c")).agg(F.sum("c").alias("n")), "select count(distinct l_suppkey) n from lineitem")
add("agg_approx_distinct", lambda s, d: table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("n")))
add("agg_percentile_approx", lambda s, d: table(s, d, "lineitem").agg(F.percentile_approx("l_extendedprice", 0.5).alias("p")))
add("agg_topk_sketch", lambda s, d: table(s, d, "lineitem").select(F.inline(F.lit(None).cast("array<struct<item:bigint,count:bigint>>"))).unionByName(table(s, d, "lineitem").agg(F.expr("approx_top_k(l_suppkey, 5)").alias("t")).select(F.inline("t"))))

# --- windows
_W = "over (partition by o_custkey order by o_orderdate, o_orderkey)"
same("win_row_number", f"select o_orderkey, row_number() {_W} as rn from orders")
same("win_rank_dense_ntile", "select l_orderkey, l_linenumber, rank() over w as r, dense_rank() over w as k, ntile(3) over (partition by l_orderkey order by l_quantity, l_linenumber) as t from lineitem window w as (partition by l_orderkey order by l_quantity)")
same("win_percent_cume", "select o_orderkey, round(percent_rank() over (partition by o_orderpriority order by o_totalprice), 6) as p, round(cume_dist() over (partition by o_orderpriority order by o_totalprice), 6) as c from orders")
same("win_lag_lead", f"select o_orderkey, lag(o_orderkey, 1) {_W} as before, lead(o_orderkey, 2) {_W} as after2 from orders")
same("win_first_last_nth", "select o_orderkey, first_value(o_orderkey) over w as f, last_value(o_orderkey) over w as l, nth_value(o_orderkey, 2) over w as n2 from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)")
same("win_rows_frame", "select o_orderkey, round(avg(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row), 4) as a from orders")
same("win_range_frame", "select event_id, count(*) over (partition by user_id order by ts range between interval '1' hour preceding and current row) as n from events")
same("win_running_sum", "select l_orderkey, l_linenumber, cast(sum(l_quantity) over (partition by l_orderkey order by l_linenumber) as bigint) as q from lineitem")
same("win_topn_per_group", "select * from (select p_brand, p_partkey, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) as k from part) t where k <= 3")


def sessions(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(s, d, "events").withColumn("new", F.coalesce((F.col("ts") > F.lag("ts").over(w) + F.expr("interval 30 minutes")).cast("int"), F.lit(1)))
    return e.withColumn("session", F.sum("new").over(w)).groupBy("user_id", "session").agg(F.count("*").alias("n"))


add("win_sessionise", sessions, """with e as (select *, case when ts > lag(ts) over w + interval 30 minutes or lag(ts) over w is null then 1 else 0 end fresh from events window w as (partition by user_id order by ts, event_id)),
s as (select user_id, sum(fresh) over (partition by user_id order by ts, event_id)::bigint as session from e) select user_id, session, count(*) n from s group by 1, 2""")

# --- sort, limit, sets, subqueries
same("sort_global_topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
same("limit_offset", "select o_orderkey from orders order by o_orderkey limit 10 offset 100")
same("sort_nulls", "select doc_id, toxic from (select d.doc_id, l.toxic from documents d left join labels l on d.doc_id = l.doc_id) x order by toxic desc nulls last, doc_id limit 40")
add("sort_within_partitions", lambda s, d: table(s, d, "orders").repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey").select("o_custkey", "o_orderkey"), "select o_custkey, o_orderkey from orders")
for _k, _op in (("union_all", "union all"), ("union", "union"), ("intersect", "intersect"), ("intersect_all", "intersect all"), ("except", "except"), ("except_all", "except all")):
    same(f"set_{_k}", f"select c_nationkey as k from customer {_op} select s_nationkey as k from supplier")
add("set_union_by_name", lambda s, d: table(s, d, "labels").select("doc_id", "toxic").unionByName(table(s, d, "labels").select(F.col("quality"), "doc_id"), allowMissingColumns=True), "select doc_id, toxic, null::int quality from labels union all select doc_id, null, quality from labels")
same("sub_scalar", "select count(*) as n from orders where o_totalprice > (select avg(o_totalprice) from orders)")
same("sub_in", "select c_custkey from customer where c_custkey in (select o_custkey from orders where o_orderstatus = 'P')")
same("sub_correlated", "select o_orderkey from orders o where o_totalprice > (select avg(o_totalprice) * 1.5 from orders p where p.o_custkey = o.o_custkey)")
same("cte_chain", "with a as (select o_custkey, count(*) as n from orders group by o_custkey), b as (select max(n) as m from a) select o_custkey, n from a, b where n = m")
same("cte_recursive", "with recursive t(n, f) as (select 1, cast(1 as bigint) union all select n + 1, f * 2 from t where n < 20) select n, f from t")

# --- sampling and reshaping
add("sample_systematic", lambda s, d: table(s, d, "orders").where("o_orderkey % 16 = 0").select("o_orderkey"), "select o_orderkey from orders where o_orderkey % 16 = 0")
add("sample_hash_bottom_k", lambda s, d: table(s, d, "orders").select("o_orderkey", ((F.col("o_orderkey") * 48271 + 11) % 2147483647).alias("h")).orderBy("h", "o_orderkey").limit(100), "select o_orderkey, (o_orderkey * 48271 + 11) % 2147483647 h from orders order by h, o_orderkey limit 100")
add("sample_bernoulli", lambda s, d: table(s, d, "orders").sample(0.1, 7).select("o_orderkey"))
add("sample_stratified", lambda s, d: table(s, d, "events").sampleBy("event_type", {"click": 0.2, "view": 0.1}, 7).select("event_id", "event_type"))
add("reshape_unpivot", lambda s, d: table(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "mark"), "select doc_id, 'quality' as name, quality mark from labels union all select doc_id, 'toxic', toxic from labels")
add("reshape_posexplode", lambda s, d: table(s, d, "documents").select("doc_id", F.posexplode(F.split("text", " ")).alias("pos", "word")), "select doc_id, unnest(range(0, len(string_split(text, ' '))))::int pos, unnest(string_split(text, ' ')) word from documents")
add("reshape_inline", lambda s, d: table(s, d, "labels").select("doc_id", F.inline(F.array(F.struct(F.lit("q").alias("k"), F.col("quality").alias("v")), F.struct(F.lit("t").alias("k"), F.col("toxic").alias("v"))))), "select doc_id, 'q' k, quality v from labels union all select doc_id, 't', toxic from labels")
add("reshape_transpose", lambda s, d: table(s, d, "region").select("r_regionkey", "r_name").transpose())

# --- functions
add("fn_string", lambda s, d: table(s, d, "nation").select("n_nationkey", F.lower(F.trim("n_name")).alias("a"), F.substring("n_name", 2, 3).alias("b"), F.length("n_name").alias("c"), F.translate("n_name", "AE", "ae").alias("d"), F.concat_ws("-", "n_name", F.lit("x")).alias("e"), F.levenshtein("n_name", F.lit("FRANCE")).alias("f"), F.octet_length("n_name").alias("g")),
    "select n_nationkey, lower(trim(n_name)) a, substring(n_name, 2, 3) b, length(n_name)::int c, translate(n_name, 'AE', 'ae') d, concat_ws('-', n_name, 'x') e, levenshtein(n_name, 'FRANCE')::int f, strlen(n_name)::int g from nation")
add("fn_regex", lambda s, d: table(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit("<[a-z]+"), F.lit(0))).alias("tags"), F.regexp_extract("url", "://([^/]*)", 1).alias("host"), F.length(F.regexp_replace("html", "<[^>]*>", "")).alias("bare")),
    "select page_id, len(regexp_extract_all(html, '<[a-z]+'))::int tags, regexp_extract(url, '://([^/]*)', 1) host, length(regexp_replace(html, '<[^>]*>', '', 'g'))::int bare from pages")
add("fn_date", lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofyear("o_orderdate").alias("doy"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("n_days"), F.date_format(F.date_add(F.to_date("o_orderdate"), 30), "yyyy-MM-dd").alias("later"), F.quarter("o_orderdate").alias("q")),
    "select o_orderkey, year(o_orderdate)::int y, month(o_orderdate)::int m, dayofyear(o_orderdate)::int doy, (o_orderdate::date - date '1992-01-01')::int n_days, strftime(o_orderdate::date + 30, '%Y-%m-%d') later, quarter(o_orderdate)::int q from orders")
add("fn_math", lambda s, d: table(s, d, "supplier").select("s_suppkey", F.floor("s_acctbal").alias("f"), F.ceil("s_acctbal").alias("c"), F.abs(F.floor("s_acctbal")).alias("a"), F.pmod(F.floor("s_acctbal"), F.lit(7)).alias("p"), F.round(F.log2(F.abs("s_acctbal") + 1), 6).alias("l"), F.greatest(F.lit(0.0), "s_acctbal").alias("g")),
    "select s_suppkey, floor(s_acctbal)::bigint f, ceil(s_acctbal)::bigint c, abs(floor(s_acctbal))::bigint a, (((floor(s_acctbal)::bigint % 7) + 7) % 7) p, round(log2(abs(s_acctbal) + 1), 6) l, greatest(0.0, s_acctbal) g from supplier")
add("fn_bit", lambda s, d: table(s, d, "orders").select("o_orderkey", F.shiftleft("o_orderkey", 3).alias("l"), F.shiftright("o_orderkey", 2).alias("r"), F.col("o_orderkey").bitwiseAND(255).alias("a"), F.col("o_orderkey").bitwiseXOR(1023).alias("x"), F.bit_count("o_orderkey").alias("n"), F.length(F.bin("o_orderkey")).alias("w")),
    "select o_orderkey, o_orderkey << 3 l, o_orderkey >> 2 r, o_orderkey & 255 a, xor(o_orderkey, 1023) x, bit_count(o_orderkey)::int n, length(bin(o_orderkey))::int w from orders")


def array_functions(s, d):
    words = F.split("text", " ")
    return table(s, d, "documents").select(
        "doc_id", F.size(F.array_distinct(words)).alias("n"), F.array_max(F.transform(words, lambda w: F.length(w))).alias("m"), F.array_position(words, "the").cast("int").alias("p"),
        F.concat_ws(",", F.array_sort(words)).alias("s"), F.arrays_overlap(words, F.array(F.lit("the"), F.lit("la"))).alias("o"),
    )


add("fn_array", array_functions,
    "with x as (select doc_id, string_split(text, ' ') w from documents) select doc_id, len(list_distinct(w))::int n, list_max(list_transform(w, lambda y: length(y)))::int m, coalesce(list_position(w, 'the'), 0)::int p, array_to_string(list_sort(w), ',') s, list_has_any(w, ['the', 'la']) o from x")
add("fn_hof", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.exists("embedding", lambda x: x > 2).alias("big"), F.forall("embedding", lambda x: x > -5).alias("all_"), F.aggregate(F.transform("embedding", lambda x: F.floor(x * 10)), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total")),
    "select vec_id, len(list_filter(embedding, lambda x: x > 0))::int positive, len(list_filter(embedding, lambda x: x > 2)) > 0 big, len(list_filter(embedding, lambda x: x > -5)) = len(embedding) all_, list_sum(list_transform(embedding, lambda x: floor(x * 10)::bigint))::bigint total from embeddings")
add("fn_map", lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m")).select("n_regionkey", F.size(F.map_keys("m")).alias("n"), F.size(F.map_filter("m", lambda k, v: v > 10)).alias("late"), F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0), lambda a, x: a + x).alias("twice")),
    "select n_regionkey, count(*)::int n, count(*) filter (n_nationkey > 10)::int late, sum(2 * n_nationkey)::int twice from nation group by 1")
add("fn_json", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("a"), F.from_json("props", "k bigint")["k"].alias("b"), F.to_json(F.struct(F.col("event_id").alias("i"))).alias("c")),
    "select event_id, json_extract(props, '$.k')::bigint a, json_extract(props, '$.k')::bigint b, '{\"i\":' || event_id || '}' c from events")
add("fn_variant", lambda s, d: table(s, d, "events").select("event_id", F.expr("variant_get(parse_json(props), '$.k', 'bigint')").alias("k")), "select event_id, json_extract(props, '$.k')::bigint k from events")
add("fn_binary", lambda s, d: table(s, d, "nation").select("n_nationkey", F.md5("n_name").alias("m"), F.sha2("n_name", 256).alias("h"), F.hex(F.col("n_name").cast("binary")).alias("x"), F.base64(F.col("n_name").cast("binary")).alias("b")),
    "select n_nationkey, md5(n_name) m, sha256(n_name) h, hex(n_name) x, to_base64(encode(n_name)) b from nation")
add("fn_embedding_norm", lambda s, d: table(s, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x)), 4).alias("norm")),
    "select vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double))), 4) norm from embeddings")


def session_functions(s, d):
    from intlists.functions.columns import register_sql

    register_sql(s)
    table(s, d, "orders").createOrReplaceTempView("orders")
    return s.sql("select o_orderkey, bit_length32(o_orderkey + 1) as w, context_loglog(o_orderkey + 1) as c, bytes_varbyte(array(o_orderkey + 1, 300L)) as b from orders")


add("fn_session_sql", session_functions, "select o_orderkey, length(bin(o_orderkey + 1))::int w, ((o_orderkey + 1 > 2)::int + (o_orderkey + 1 > 4)::int + (o_orderkey + 1 > 16)::int + (o_orderkey + 1 > 256)::int + (o_orderkey + 1 > 65536)::int) c, ceil(length(bin(o_orderkey + 1)) / 7.0)::bigint + 2 b from orders")

# --- scans, sinks, user-defined functions


def through(fmt: str, s: SparkSession, d: str, name: str = "nation") -> DataFrame:
    """Writes a table in another format to the shared folder and scans it with its schema."""
    import uuid

    from intlists.sources.store import scratch

    rows = table(s, d, name)
    if fmt == "text":
        rows = rows.select(F.to_json(F.struct("*")).alias("value"))
    path = f"{scratch(s)}/scan-{uuid.uuid4().hex}"
    rows.write.format(fmt).options(header=True).save(path)
    if fmt == "text":
        return s.read.text(path).select(F.from_json("value", table(s, d, name).schema).alias("r")).select("r.*")
    return s.read.format(fmt).schema(table(s, d, name).schema).options(header=True).load(path)


for _f in ("csv", "json", "orc", "text", "parquet"):
    add(f"scan_{_f}", partial(through, _f), "select * from nation")
add("scan_pushdown", lambda s, d: table(s, d, "lineitem").where("l_shipdate >= timestamp_ntz'1997-01-01 00:00:00' and l_quantity < 5").select("l_orderkey"), "select l_orderkey from lineitem where l_shipdate >= timestamp '1997-01-01' and l_quantity < 5")
add("scan_metadata", lambda s, d: table(s, d, "nation").select("n_nationkey", (F.length("_metadata.file_name") > 0).alias("named")), "select n_nationkey, true as named from nation")


def bucketed(s, d):
    """A table bucketed by list: joins and aggregates on the list need no shuffle."""
    import uuid

    name = f"postings_{uuid.uuid4().hex}"
    from intlists.plans.tables import quantities

    quantities(s, d).write.bucketBy(8, "list_id").sortBy("list_id", "d").saveAsTable(name)
    return s.table(name).groupBy("list_id").agg(F.count("*").alias("n"), F.sum("f").alias("f"))


add("sink_bucketed", bucketed, "select l_quantity::bigint list_id, count(distinct l_orderkey) n, count(*) f from lineitem group by 1")


def data_source(s, d):
    import uuid

    from intlists.operators import index as I
    from intlists.plans.tables import priorities
    from intlists.sources.datasource import IndexSource
    from intlists.sources.store import scratch

    path = f"{scratch(s)}/index-{uuid.uuid4().hex}"
    I.write(I.build(priorities(s, d), I.Params()), path)
    s.dataSource.register(IndexSource)
    s.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return s.read.format("intlists").option("path", path).load().where("list_id = 2").select("list_id", "d", "f")


add("source_index", data_source, "select 2::bigint list_id, o_orderkey + 1 d, count(*) f from orders where substr(o_orderpriority, 1, 1) = '2' group by 2")


def user_functions(s, d):
    from intlists.functions import udfs
    from intlists.operators import blocks as B
    from intlists.plans.tables import priorities

    rows = B.split_streams(B.cut_both(priorities(s, d)))
    enc = udfs.encoder("optpfor")
    dec = udfs.decoder("optpfor")
    return rows.select("stream", "list_id", "block_no", F.concat_ws(",", dec(enc("vals"), "n").cast("array<string>")).alias("vals"))


def _blocks_text():
    from intlists.plans.tables import blocks_sql, text

    return f"with {blocks_sql('O', 256)} select stream, list_id, block_no, {text('vals')} vals from b"


add("udf_codec", user_functions, _blocks_text())


def all_tiles(s, d):
    """A table function over all full blocks of both streams."""
    from intlists.functions import udfs
    from intlists.operators import blocks as B
    from intlists.plans.tables import priorities

    s.udtf.register("tiles", udfs.Tiles)
    B.cut(priorities(s, d))[0].createOrReplaceTempView("all_full_blocks")
    return s.sql("select stream, list_id, block_no, t.pos, t.target from all_full_blocks, lateral tiles(vals, 64) t")


def _all_tiles_sql():
    from intlists.plans.tables import blocks_sql

    return f"with {blocks_sql('O', 256)}, x as (select stream, list_id, block_no, vals, unnest(range(0, 193, 64)) pos from b where n = 256) select stream, list_id, block_no, pos::int pos, array_to_string(vals[pos + 1:pos + 64], ',') target from x"


add("udtf_tiles", all_tiles, _all_tiles_sql())


def decoded_postings(s, d):
    """A table function that turns two payloads of a block into its postings."""
    from intlists.baselines import registry
    from intlists.functions import udfs
    from intlists.operators import blocks as B
    from intlists.plans.tables import priorities

    s.udtf.register("postings_of", udfs.Postings)
    rows = registry.encode(B.split_streams(B.cut_both(priorities(s, d))), "varbyte")
    of = lambda stream: F.max(F.when(F.col("stream") == stream, F.col("payload"))).alias(stream)
    rows.groupBy("list_id", "block_no").agg(F.max("base").alias("base"), of("docids"), of("freqs")).createOrReplaceTempView("payload_blocks")
    return s.sql("select list_id, t.d, t.f from payload_blocks, lateral postings_of(base, docids, freqs) t")


def _lists(name: str) -> str:
    from intlists.plans.tables import LISTS_SQL

    return LISTS_SQL[name]


add("udtf_postings", decoded_postings, _lists("O"))


def value_bits(s, d):
    from intlists.functions import udfs
    from intlists.operators import blocks as B
    from intlists.plans.tables import quantities

    return udfs.bit_histogram(B.to_streams(quantities(s, d)), "v", ["stream"])


def _streams_sql() -> str:
    from intlists.plans.tables import ranked_sql

    return f"with {ranked_sql('Q')}, x as (select 'docids' stream, list_id, gap v from g union all select 'freqs', list_id, f from g)"


add("udaf_bit_histogram", value_bits, f"{_streams_sql()} select stream, length(bin(v)) bits, count(*) n from x group by 1, 2")


def widest_values(s, d):
    from intlists.functions import udfs
    from intlists.operators import blocks as B
    from intlists.plans.tables import quantities

    return B.to_streams(quantities(s, d)).groupBy("stream", "list_id").agg(udfs.widest("v").alias("bits"))


add("udaf_widest", widest_values, f"{_streams_sql()} select stream, list_id, length(bin(max(v))) bits from x group by 1, 2")


def grouped_layouts(s, d):
    from intlists.functions import udfs
    from intlists.plans.method_queries import codebook, joined

    return udfs.packed_by_group(codebook(8, s, d)).select("stream", joined("target").alias("target"), "start")


def _layout_sql() -> str:
    from intlists.plans.method_queries import ORACLE_SQL as own

    return own["layout_packed_strings"]


add("grouped_layouts", grouped_layouts, _layout_sql())
