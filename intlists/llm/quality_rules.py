"""Quality rules: a threshold table compiled into one Spark projection.

RULES is the table. Each rule compares two whole-number measures of a text,
`100 * part` against `percent * whole`, so that no floating point decides.
The measures are built-in expressions on the text alone: code points in words,
symbols, repeated lines, words in repeated 8-word windows, stop words, list
lines. There is no shuffle and no Python.

Null texts have no words: every count is 0 and the base rule fails them. Texts
of any length are taken whole; the windows of a text are held as one array of
64-bit hashes, and only texts that have equal windows sort them. Repeated rows
give repeated results, an empty table an empty one; only the id and text columns
are read, so further columns can't clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import SPACES, ascii_lower, documents, quoted

SYMBOLS = "#*$%&|<>"
WINDOW = 8
#: Frequent function words of the corpus' languages.
STOP_WORDS = (
    "the", "of", "and", "to", "in", "is", "that", "for", "it", "on", "are", "be", "with", "as", "was", "this", "by",
    "de", "la", "le", "les", "et", "des", "en", "un", "une", "que", "qui", "du", "dans", "est", "pour",
    "el", "los", "las", "y", "del", "se", "con", "por", "su", "al", "una",
    "der", "die", "und", "den", "von", "das", "zu", "mit", "ist", "ein", "dem", "nicht", "auf",
)
#: (name, part, comparison, percent, whole): rejected where 100 * part  <comparison>  percent * whole.
RULES = (
    ("short", "n_words", "<", 2000, "one"),
    ("repetitive", "n_repeat_words", ">", 30, "n_words"),
    ("short_words", "word_chars", "<", 200, "n_words"),
    ("long_words", "word_chars", ">", 2000, "n_words"),
    ("symbols", "n_symbols", ">", 50, "n_words"),
    ("repeated_lines", "n_dup_lines", ">", 50, "n_lines"),
    ("no_stop_words", "n_stop_words", "<", 1, "n_words"),
)
BASE = ("short", "repetitive")


def _rule(name: str) -> Column:
    _, part, sign, percent, whole = next(r for r in RULES if r[0] == name)
    left = 100 * F.col(part)
    right = F.lit(percent) if whole == "one" else percent * F.col(whole)
    return left < right if sign == "<" else left > right


def measures(docs: DataFrame, text_col: str = "text", carry: Column | None = None) -> DataFrame:
    """One row a document: `carry` (as column `row`; by default doc_id) and every
    measure that RULES names."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    step = docs.select((F.col("doc_id") if carry is None else carry).alias("row"), text.alias("t"))
    step = step.select(
        "row",
        F.length(F.translate("t", SPACES, "")).cast("long").alias("word_chars"),
        (F.length("t") - F.length(F.translate("t", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        F.filter(F.split("t", r"[ \t-\r]+"), lambda w: w != "").alias("w"),
        F.filter(F.split("t", "\n"), lambda x: F.translate(x, SPACES, "") != "").alias("lines"),
    )
    first = F.size("w") - (WINDOW - 1)
    starts = F.when(first >= 1, F.sequence(F.lit(1), first)).otherwise(F.array().cast("array<int>"))
    stop = F.array(*map(F.lit, STOP_WORDS))
    step = step.select(
        "row", "word_chars", "n_symbols",
        F.size("w").cast("long").alias("n_words"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.size(F.filter("w", lambda x: ascii_lower(x).isin(*STOP_WORDS))).cast("long").alias("n_stop_words"),
        F.transform(starts, lambda i: F.xxhash64(F.slice("w", i, WINDOW))).alias("h"),
    )
    # Sorted (hash, place) pairs, only where two windows are equal at all.
    none = F.array().cast("array<struct<h:bigint,i:int>>")
    step = step.withColumn(
        "s",
        F.when(F.size(F.array_distinct("h")) < F.size("h"), F.array_sort(F.transform("h", lambda x, i: F.struct(x.alias("h"), i.alias("i"))))).otherwise(none),
    ).drop("h")
    twice = F.filter(
        F.transform(
            "s",
            lambda x, j: F.when(
                (x["h"] == F.get(F.col("s"), j - 1)["h"]) | (x["h"] == F.get(F.col("s"), j + 1)["h"]), x["i"]
            ),
        ),
        lambda i: i.isNotNull(),
    )
    step = step.withColumn("p", F.array_sort(twice)).drop("s")
    covered = F.aggregate(
        "p",
        F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last")),
        lambda a, i: F.struct((a["n"] + F.least(F.lit(WINDOW), i - a["last"])).alias("n"), i.alias("last")),
        lambda a: a["n"].cast("long"),
    )
    return step.withColumn("n_repeat_words", covered).drop("p")


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    rows = measures(docs, text_col, F.col(id_col))
    base = _rule(BASE[0]) | _rule(BASE[1])
    above = F.monotonically_increasing_id() >= 0
    rest = [F.when(_rule(name), F.lit(name)) for name, *_ in RULES]
    return rows.select(
        F.col("row").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        base.alias("base_failed"),
        (~(base | _any(_rule(n) for n, *_ in RULES if n not in BASE)) & above).alias("kept"),
        F.concat_ws(",", *rest).alias("failed_rules"),
    )


def kept_documents(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of `docs`, with all their columns, that no rule rejects."""
    rows = measures(docs, text_col, F.struct(*[F.col(quoted(c)) for c in docs.columns]))
    # Filters on results must stay above the projection: pushed into it, they would hold
    # each measure's whole expression once for every time a rule names it. An always
    # true test of a value that is not deterministic keeps them there.
    rows = rows.withColumn("place", F.monotonically_increasing_id())
    return rows.where(~_any(_rule(name) for name, *_ in RULES) & (F.col("place") >= 0)).select("row.*")


def _any(tests) -> Column:
    out = F.lit(False)
    for t in tests:
        out = out | t
    return out


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir))


def _sql(source: str = "documents") -> str:
    def rule(name):
        _, part, sign, percent, whole = next(r for r in RULES if r[0] == name)
        return f"100 * {part} {sign} {percent}" + ("" if whole == "one" else f" * {whole}")

    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)
    names = [r[0] for r in RULES]
    return f"""
with w as (select doc_id, coalesce(text, '') t, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') w,
  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) l from {source}),
wins as (select doc_id, i, array_to_string(w[i:i + {WINDOW - 1}], ' ') k
  from (select doc_id, w, unnest(range(1, len(w) - {WINDOW - 2})) i from w)),
twice as (select doc_id, i, least({WINDOW}, i - coalesce(lag(i) over (partition by doc_id order by i), -{WINDOW})) part
  from (select doc_id, i, count(*) over (partition by doc_id, k) c from wins) where c > 1),
rep as (select doc_id, sum(part)::bigint n from twice group by doc_id),
m as (select w.doc_id, len(w)::bigint n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::bigint word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::bigint n_symbols, len(l)::bigint n_lines,
  (len(l) - len(list_distinct(l)))::bigint n_dup_lines, coalesce(rep.n, 0)::bigint n_repeat_words,
  len(list_filter(w, lambda x: translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') in ({stop})))::bigint n_stop_words
  from w left join rep on rep.doc_id = w.doc_id)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  ({" or ".join(rule(n) for n in BASE)}) base_failed, not ({" or ".join(f"({rule(n)})" for n in names)}) kept,
  concat_ws(',', {", ".join(f"case when {rule(n)} then '{n}' end" for n in names)}) failed_rules from m"""


QUERIES = {"op4_quality_rules": op4_quality_rules}
ORACLE_SQL = {"op4_quality_rules": _sql()}
