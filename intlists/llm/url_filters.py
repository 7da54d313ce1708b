"""URL filters: suffix rules first, then a path-template tree per host.

Everything is DataFrame expressions. The url table is touched twice: once to
count distinct (host, lexical template) pairs, once to join the verdicts of
those pairs back. All tree work runs on the counted pairs.

The tree. A path's segments that hold a digit become `*` at once (ids, dates,
pages). Then, level by level from the root, the children of one parent that are
many and rarely repeated are variable too and become `*`. Levels go on as long as
some parent has enough templates below it to have that many children, however deep
that is; the segments below it stay as they are. Each resulting
template has the number of its urls that the rules block or allow; siblings
(templates that differ in their last segment only) with labelled urls whose block
share does not differ significantly from their parent's are merged into one branch;
siblings without labelled urls are judged by the prior alone; and a template is rejected when its branch's share of blocked
urls, smoothed towards a prior, reaches a threshold.

Nulls, urls without `://` and empty urls have an empty host and path; they match
no rule and stay allowed unless their (empty) template is impure. Repeated rows
give repeated results. An empty table gives an empty result. Only the id and url
columns are read, so further columns can't clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import LOWER, UPPER, ascii_lower, materialise

#: Fixed values of the production rule set: (verdict, host suffix, path prefix).
RULES = (
    ("block", "net", "/"),
    ("allow", "example.net", "/en/"),
    ("block", "example.com", "/de/"),
    ("allow", "org", "/fr/"),
)
#: Levels that run before it is looked at whether deeper ones are needed.
DEPTH = 4
#: A parent with more children than this, seen fewer than MIN_REPEATS times each on average, has a variable segment.
MAX_CHILDREN, MIN_REPEATS = 16, 4
#: Smoothing: PSEUDO urls of which PRIOR_PERCENT are blocked; rejected from REJECT_PERCENT on.
PSEUDO, PRIOR_PERCENT, REJECT_PERCENT = 4, 10, 70


def url_parts(url: Column) -> tuple[Column, Column]:
    host = F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit(""))
    path = F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))
    return ascii_lower(host), path


def rule_columns(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits and its verdict; both null where none fits."""
    name = verdict = F.lit(None).cast("string")
    for kind, suffix, prefix in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == suffix) | host.endswith("." + suffix)) & path.startswith(prefix)
        name = F.when(fits, F.lit(suffix + prefix)).otherwise(name)
        verdict = F.when(fits, F.lit(kind)).otherwise(verdict)
    return name, verdict


def lexical_template(path: Column) -> Column:
    """Non-empty segments with those that hold a digit as `*`."""
    segments = F.filter(F.split(path, "/"), lambda s: s != "")
    return F.concat_ws("/", F.transform(segments, lambda s: F.when(s.rlike("[0-9]"), F.lit("*")).otherwise(s)))


def _one_level(tree: DataFrame, level: int) -> DataFrame:
    child = F.coalesce(F.get("seg", F.lit(level - 1)), F.lit(""))
    tree = tree.withColumn("child", child)
    fan = (
        tree.groupBy("host", "tpl", "child").agg(F.sum("n").alias("n")).groupBy("host", "tpl")
        .agg(F.count("*").alias("children"), F.sum("n").alias("urls"))
        .where((F.col("children") > MAX_CHILDREN) & (F.col("urls") < MIN_REPEATS * F.col("children")))
        .select("host", "tpl", F.lit(True).alias("variable"))
    )
    step = F.when(F.col("child") == "", F.lit("")).when(F.col("variable"), F.lit("/*")).otherwise(F.concat(F.lit("/"), F.col("child")))
    return tree.join(fan, ["host", "tpl"], "left").withColumn("tpl", F.concat("tpl", step)).drop("variable", "child")


def _templates(tree: DataFrame) -> DataFrame:
    """Adds tpl, level by level. A parent with at most MAX_CHILDREN templates below it can't
    have a variable segment there, nor can what is under it."""
    done, below = 0, F.size("seg")
    while True:
        for level in range(done + 1, done + DEPTH + 1):
            tree = _one_level(tree, level)
        done += DEPTH
        tree = materialise(tree)
        # Paths that end here count as one child of theirs.
        crowded = tree.where(below >= done).groupBy("host", "tpl").agg(F.count("*").alias("m"), F.max(below).alias("deepest"))
        if crowded.where((F.col("m") > MAX_CHILDREN) & (F.col("deepest") > done)).isEmpty():
            rest = F.concat(F.lit("/"), F.array_join(F.slice("seg", F.lit(done + 1), F.greatest(below - done, F.lit(0))), "/"))
            return tree.withColumn("tpl", F.concat("tpl", F.when(below > done, rest).otherwise("")))


def judge_urls(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES) -> DataFrame:
    host, path = url_parts(F.col(url_col))
    rows = pages.select(F.col(id_col).alias("page_id"), host.alias("host"), path.alias("path"))
    rule, given = rule_columns(F.col("host"), F.col("path"), rules)
    rows = rows.select("page_id", "host", "path", rule.alias("rule"), given.alias("given"), lexical_template(F.col("path")).alias("lex"))

    tree = rows.groupBy("host", "lex").agg(
        F.count("*").alias("n"),
        F.count_if(F.col("given") == "block").alias("bad"),
        F.count_if(F.col("given").isNotNull()).alias("known"),
    )
    tree = materialise(tree)  # small, and read by every level
    tree = tree.withColumn("seg", F.split("lex", "/")).withColumn("tpl", F.lit(""))
    tree = _templates(tree)
    tree = tree.withColumn("parent", F.regexp_replace("tpl", "/[^/]*$", ""))
    branch = tree.groupBy("host", "parent", "tpl").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"), F.sum("known").alias("known"))
    above = branch.groupBy("host", "parent").agg(F.sum("bad").alias("p_bad"), F.sum("known").alias("p_known"))
    # Squared two-proportion statistic in whole numbers: alike if (b*P - B*k)^2 * 1 <= 4 * k * B * (P - B).
    b, k, B, P = (F.col(c).cast("double") for c in ("bad", "known", "p_bad", "p_known"))
    branch = branch.join(above, ["host", "parent"]).withColumn(
        "alike", (F.col("known") > 0) & ((b * P - B * k) * (b * P - B * k) <= 4 * k * B * (P - B))
    )
    merged = branch.where("alike").groupBy("host", "parent").agg(F.sum("bad").alias("m_bad"), F.sum("known").alias("m_known"))
    branch = branch.join(merged, ["host", "parent"], "left")
    bad = F.when(F.col("alike"), F.col("m_bad")).otherwise(F.col("bad"))
    known = F.when(F.col("alike"), F.col("m_known")).otherwise(F.col("known"))
    rejected = 100 * bad + PSEUDO * PRIOR_PERCENT >= REJECT_PERCENT * (known + PSEUDO)
    branch = branch.select("host", "tpl", rejected.alias("rejected"))

    verdicts = tree.select("host", "lex", "tpl").join(branch, ["host", "tpl"]).select("host", "lex", "tpl", "rejected")
    return rows.join(verdicts, ["host", "lex"]).select(
        "page_id", "host", "path", "rule",
        F.coalesce("given", F.when(F.col("rejected"), F.lit("block")).otherwise(F.lit("allow"))).alias("verdict"),
        F.col("tpl").alias("template"),
    )


def op8_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def _sql() -> str:
    ordered = sorted(RULES, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    test = "(host = '{1}' or ends_with(host, '.{1}')) and starts_with(path, '{2}')"
    name = "case " + " ".join(f"when {test.format(*r)} then '{r[1]}{r[2]}'" for r in ordered) + " end"
    given = "case " + " ".join(f"when {test.format(*r)} then '{r[0]}'" for r in ordered) + " end"
    return f"""
with recursive parts as (select page_id, coalesce(translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), '{UPPER}', '{LOWER}'), '') host,
  coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') path from pages),
ruled as (select *, {name} as rule, {given} as given,
  array_to_string(list_transform(list_filter(string_split(path, '/'), lambda s: s <> ''),
    lambda s: case when regexp_matches(s, '[0-9]') then '*' else s end), '/') lex from parts),
t0 as (select host, lex, count(*) n, count(*) filter (given = 'block') bad, count(given) known, string_split(lex, '/') seg from ruled group by host, lex),
deep as (select max(len(seg)) levels from t0),
lev as (select host, lex, n, bad, known, seg, '' tpl, 0 as level from t0 union all
  select host, lex, n, bad, known, seg, tpl || case when child = '' then '' when children > {MAX_CHILDREN} and urls < {MIN_REPEATS} * children then '/*' else '/' || child end, level + 1
  from (select *, count(distinct child) over p as children, sum(n) over p as urls from (select *, coalesce(seg[level + 1], '') child from lev where level < (select levels from deep))
    window p as (partition by host, tpl))),
t as (select * from lev where level = (select levels from deep)),
tree as (select *, regexp_replace(tpl, '/[^/]*$', '') parent from t),
branch as (select host, parent, tpl, sum(bad)::double b, sum(known)::double k from tree group by all),
tested as (select *, sum(b) over p as pb, sum(k) over p as pk from branch window p as (partition by host, parent)),
alike as (select *, k > 0 and (b * pk - pb * k) * (b * pk - pb * k) <= 4 * k * pb * (pk - pb) as same from tested),
pooled as (select host, tpl, case when same then sum(b) filter (same) over p else b end b,
  case when same then sum(k) filter (same) over p else k end k from alike window p as (partition by host, parent)),
judged as (select tree.host, tree.lex, tree.tpl, 100 * b + {PSEUDO * PRIOR_PERCENT} >= {REJECT_PERCENT} * (k + {PSEUDO}) rejected
  from tree join pooled on pooled.host = tree.host and pooled.tpl = tree.tpl)
select page_id, r.host, path, rule, coalesce(given, case when rejected then 'block' else 'allow' end) verdict, tpl as template
from ruled r join judged j on j.host = r.host and j.lex = r.lex"""


QUERIES = {"op8_url_filters": op8_url_filters}
ORACLE_SQL = {"op8_url_filters": _sql()}
