"""Queries of the codec's methods, with DuckDB SQL where it can say the same."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from intlists.baselines import registry, words
from intlists.functions import columns as C
from intlists.operators import blocks as B
from intlists.operators import codebook as K
from intlists.operators import context as X
from intlists.operators import decode as D
from intlists.operators import encode as E
from intlists.operators import index as I
from intlists.operators import layout as L
from intlists.operators import measures as M
from intlists.operators import postings as P
from intlists.operators import query as R
from intlists.operators import reorder
from intlists.operators import sampling, select
from intlists.plans import indexes
from intlists.plans import parse_sql as Q
from intlists.plans import tables as T
from intlists.plans.tables import text
from intlists.sources.store import written

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def add(key: str, f, sql: str | None = None) -> None:
    QUERIES[key] = f
    if sql is not None:
        ORACLE_SQL[key] = sql


def joined(c) -> F.Column:
    return F.concat_ws(",", (F.col(c) if isinstance(c, str) else c).cast("array<string>"))


def lists(name: str):
    return T.LISTS[name]


def full_blocks(name: str, size: int = 256):
    return lambda s, d: B.cut(lists(name)(s, d), size)[0]


# --- postings, gaps, streams, blocks

add("postings_documents", T.documents, T.TERMS_SQL["T"])
add("postings_pages", T.pages, T.TERMS_SQL["pages"])
add("postings_turns", T.turns, T.TERMS_SQL["turns"])
add("gaps_documents", lambda s, d: P.to_gaps(T.documents(s, d), "term").select("term", "d", "gap"),
    f"select term, d, d - lag(d, 1, 0) over (partition by term order by d) gap from ({T.TERMS_SQL['T']})")
add("gaps_roundtrip", lambda s, d: P.from_gaps(P.to_gaps(T.quantities(s, d))).select("list_id", F.col("restored").alias("d"), "f"), T.LISTS_SQL["Q"])
for _n in "QP":
    add(f"gaps_bucketed_{_n.lower()}", lambda s, d, n=_n: P.ranked(lists(n)(s, d), bucket=1 << 10).select("list_id", "d", "gap", "rn"), f"with {T.ranked_sql(_n)} select list_id, d, gap, rn from g")
add("postings_invalid", lambda s, d: P.reject_invalid(T.quantities(s, d)).agg(F.count("*").alias("n")), "select 0::bigint n")
add("postings_id_check", lambda s, d: P.check_ids(P.with_list_id(T.documents(s, d))).agg(F.count("*").alias("n")), "select 0::bigint n")
_streams = f"with {T.ranked_sql('Q')} select 'docids' stream, list_id, rn pos, d, gap v from g union all select 'freqs', list_id, rn, d, f from g"
add("streams_separate", lambda s, d: B.to_streams(T.quantities(s, d)), _streams)
add("streams_interleaved", lambda s, d: B.to_streams(T.quantities(s, d), "posting"), f"with {T.ranked_sql('Q')} select list_id, rn pos, d, gap, f from g")
add("streams_block", lambda s, d: B.cut_both(T.quantities(s, d)).select("list_id", "block_no", "n", "base", "last", joined("gaps").alias("gaps"), joined("freqs").alias("freqs")),
    f"with {T.blocks_sql('Q', 256)} select list_id, block_no, n::integer n, base, last, {text('gs')} gaps, {text('fs')} freqs from b0")
for _n in "QS":
    for _k, _i, _op in (("blocks", 0, "="), ("tails", 1, "<")):
        add(f"{_k}_cut_{_n.lower()}", lambda s, d, n=_n, i=_i: B.cut(lists(n)(s, d))[i].withColumn("vals", joined("vals")),
            f"with {T.blocks_sql(_n, 256)} select stream, list_id, block_no, n::integer n, base, last, {text('vals')} vals from b where n {_op} 256")
_run = "list_max(list_transform(string_split(array_to_string(list_transform(vals, lambda x: case when x = 1 then '1' else ' ' end), ''), ' '), lambda x: len(x)))"
add("block_stats", lambda s, d: B.stats(full_blocks("Q")(s, d)).drop("vals", "base", "last", "n"),
    f"""with {T.blocks_sql("Q", 256)} select stream, list_id, block_no, list_max(vals) vmax, list_min(vals) vmin, list_sort(vals)[128] vmed, list_sum(vals)::bigint vsum,
len(list_filter(vals, lambda x: x = 1))::integer ones, {_run}::integer longest_run from b where n = 256""")

# --- sampling and selection


def targets(name, width, period, s, d):
    c = sampling.count_targets(full_blocks(name)(s, d), width, period)
    return c.select("stream", "len", joined("target").alias("target"), "freq")


for _n in "QO":
    for _w in (4, 8, 16):
        add(f"targets_exhaustive_w{_w}_{_n.lower()}", partial(targets, _n, _w, "exhaustive"), f"with {T.targets_sql(_n, 256, _w)} select stream, len, {text('target')} target, freq from c")
for _n, _p in (("Q", 16), ("E", 64), ("Q", 1024), ("S", 2048)):
    add(f"targets_period_{_p}", partial(targets, _n, 16, _p), f"with {T.targets_sql(_n, 256, 16, _p)} select stream, len, {text('target')} target, freq from c")
add("targets_bottom_k", lambda s, d: sampling.bottom_k(full_blocks("Q")(s, d), 16, 500).select("stream", "len", joined("target").alias("target"), "freq"),
    f"""with {T.blocks_sql("Q", 256)}, tl as (select stream, list_id, block_no, vals, unnest([1, 2, 4, 8, 16]) len from b where n = 256),
ti as (select *, unnest(range(0, (256 - len) // len + 1)) a from tl),
k as (select *, ((((list_id % 1000003) * 1000003 + block_no * 8191 + a * 127 + len * 31 + 1) % 2147483647) * 48271) % 2147483647 h from ti),
t as (select stream, len, vals[a * len + 1:a * len + len] target from k order by h, stream, list_id, block_no, len, a limit 500)
select stream, len, {text("target")} target, count(*) freq from t group by all""")
add("targets_sketch", lambda s, d: sampling.approx_targets(full_blocks("Q")(s, d), 4, 20))


def chosen(name, b, score, s, d, by=("stream",), width=16):
    full = X.with_context(full_blocks(name)(s, d))
    counts = sampling.count_targets(full, width, "exhaustive", list(by))
    return (select.by_volume if score == "volume" else select.by_frequency)(counts, K.capacity(b, width), list(by))


def dict_sql(name, b, score, width=16):
    return f"with {T.targets_sql(name, 256, width)}, r as (select *, row_number() over (partition by stream order by {T.ORDER_SQL[score]}) as rank from c) " + \
        f"select stream, rank::integer as rank, len, {text('target')} target, freq from r where rank <= {K.capacity(b, width)}"


for _score in ("volume", "frequency"):
    for _b in (8, 12):
        add(f"dict_{_score}_b{_b}", lambda s, d, b=_b, sc=_score: chosen("Q", b, sc, s, d).withColumn("target", joined("target")), dict_sql("Q", _b, _score))
_ctx = "(list_max(vals) > 2)::int + (list_max(vals) > 4)::int + (list_max(vals) > 16)::int + (list_max(vals) > 256)::int + (list_max(vals) > 65536)::int"
add("dict_by_context", lambda s, d: chosen("S", 8, "frequency", s, d, ("stream", "context")).withColumn("target", joined("target")),
    f"""with {T.blocks_sql("S", 256)}, tl as (select stream, {_ctx} context, vals, unnest([1, 2, 4, 8, 16]) len from b where n = 256),
ti as (select *, unnest(range(0, 256 - len + 1, len)) i from tl),
c as (select stream, context, len, vals[i + 1:i + len] target, count(*) freq from ti group by all),
r as (select *, row_number() over (partition by stream, context order by freq desc, len desc, target) as rank from c)
select stream, context, rank::integer as rank, len, {text("target")} target, freq from r where rank <= 248""")


def by_stream(s, rows, choose):
    """The strings that `choose` finds for each stream, in its order. A book's size bounds them."""
    got = {st: choose(rows.where(F.col("stream") == st)) for st in ("docids", "freqs")}
    return s.createDataFrame([(st, i, len(t), ",".join(map(str, t))) for st, own in got.items() for i, t in enumerate(own)], "stream string, rank int, len int, target string")


def adaptive(s, d):
    return by_stream(s, sampling.count_targets(full_blocks("Q")(s, d), 16), lambda counts: select.adaptive(counts, 248))


def pair_merged(s, d):
    return by_stream(s, full_blocks("O")(s, d), lambda full: select.pair_merge(full, 64, 8))


def likeliest(full, k, width=16):
    """The k likeliest strings of a memoryless source. No value but the k likeliest can
    be in them; probabilities are those among all values."""
    counts = full.select(F.explode("vals").alias("v")).groupBy("v").agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n")).first()[0]
    return select.memoryless({r.v: r.n / total for r in counts.orderBy(F.desc("n"), "v").limit(k).collect()}, k, width)


def memoryless(s, d):
    return by_stream(s, full_blocks("O")(s, d), lambda full: likeliest(full, 256))


add("dict_adaptive", adaptive)
add("dict_pair_merge", pair_merged)
add("dict_memoryless", memoryless)
add("dict_half_invariant", lambda s, d: select.check_halves(sampling.count_targets(full_blocks("Q")(s, d), 16)).agg(F.count("*").alias("violations")),
    f"""with {T.targets_sql("Q", 256, 16)} select ((select count(*) from c x left join c y on x.stream = y.stream and x.target[1:x.len // 2] = y.target where x.len > 1 and coalesce(y.freq, 0) < x.freq)
+ (select count(*) from c x left join c y on x.stream = y.stream and x.target[x.len // 2 + 1:x.len] = y.target where x.len > 1 and coalesce(y.freq, 0) < x.freq))::bigint violations""")


def codebook(b, s, d):
    return K.assemble(chosen("Q", 16 if b == 16 else b, "frequency", s, d), b, 16)


def codebook_sql(b, rank_from="c"):
    fixed = [(k, "escape", k + 1) for k in range(K.n_escapes(b))]
    fixed += [(len(fixed) + i, "run", n) for i, n in enumerate(K.run_lengths(256, 16))]
    rows = ", ".join(f"({c}, '{k}', {n})" for c, k, n in fixed)
    return f"with {T.targets_sql('Q', 256, 16)}, r as (select *, row_number() over (partition by stream order by freq desc, len desc, target) as rank from c), " + \
        f"x as (select * from (values {rows}) v(code, kind, len)) select s.stream, x.code, x.kind, x.len, '' target from x, (select distinct stream from c) s " + \
        f"union all select stream, (rank - 1 + {K.reserved(b, 16)})::integer, 'target', len, {text('target')} from r where rank <= {K.capacity(b, 16)}"


def flat_book(rows):
    return rows.select("stream", "code", "kind", "len", F.coalesce(joined("target"), F.lit("")).alias("target"))


add("codebook_layout", lambda s, d: flat_book(codebook(12, s, d)), codebook_sql(12))
add("codebook_prefix_b8", lambda s, d: flat_book(K.prefix(codebook(16, s, d), 8, 16)), codebook_sql(8))
add("layout_packed_strings", lambda s, d: L.packed_strings(codebook(8, s, d)).select("stream", joined("target").alias("target"), "start"),
    f"""with {T.targets_sql("Q", 256, 16)}, r as (select *, row_number() over (partition by stream order by freq desc, len desc, target) as rank from c),
k as (select stream, target, len, lead(target) over (partition by stream order by target) follows from r where rank <= 248),
z as (select * from k where follows is null or follows[1:len] <> target)
select stream, {text("target")} target, coalesce(sum(len) over (partition by stream order by target rows between unbounded preceding and 1 preceding), 0)::bigint start from z""")


def layout_bytes(s, d):
    books = K.books(codebook(8, s, d))
    rows = [(stream, kind, make(book).nbytes) for (stream, _), book in sorted(books.items()) for kind, make in (("rectangular", L.rectangular), ("packed", L.packed), ("overlapped", L.overlapped))]
    return s.createDataFrame(rows, "stream string, layout string, nbytes bigint")


add("layout_bytes", layout_bytes)
add("layout_bytes_plain", lambda s, d: layout_bytes(s, d).where("layout <> 'overlapped'"), f"""with recursive {Q.parse("Q")}, {Q.packed_bytes(8)}
select stream, 'packed' as layout, dictionary nbytes from book union all select stream, 'rectangular', {4 * 256 * 17}::bigint from book""")

# --- contexts

for _name, _sql in (("loglog", _ctx), ("log2", "(length(bin(list_max(vals))) - 1)"),
                    ("max_median", "(least(length(bin(list_max(vals))) // 4, 7) * 8 + least(length(bin(list_sort(vals)[128])) // 4, 7))")):
    add(f"context_{_name}", lambda s, d, n=_name: X.with_context(full_blocks("Q")(s, d), n).groupBy("stream", "context").agg(F.count("*").alias("blocks")),
        f"with {T.blocks_sql('Q', 256)} select stream, {_sql}::integer context, count(*) blocks from b where n = 256 group by all")

# --- parsing


def parsed(name, method, s, d, book=None):
    full = full_blocks(name)(s, d)
    books = {st: own[0] for st, own in I.train(full, I.Params(b=8)).items()}
    if book:
        books = {st: book(b) for st, b in books.items()}
    return E.parse_units(full, books, method).select("stream", "list_id", "block_no", "units")


def parse_sql(name):
    """CTEs `greedy` and `optimal`: units of each full block under the parses of one book a stream, b = 8."""
    return f"""{T.targets_sql(name, 256, 16)},
dict as (select stream, target, len from (select *, row_number() over (partition by stream order by freq desc, len desc, target) as rank from c) where rank <= 248),
fb as materialized (select row_number() over (order by stream, list_id, block_no) k, stream, list_id, block_no, vals from b where n = 256),
win as (select k, stream, vals, len, unnest(range(0, 256 - len + 1)) i from (select *, unnest([1, 2, 4, 8, 16, 32, 64, 128, 256]) len from fb)),
hit as materialized (select k, i, win.len, 1 cost from win join dict on dict.stream = win.stream and dict.len = win.len and dict.target = vals[i + 1:i + win.len]),
ones as (select k, i, len, 1 cost from win where len >= 32 and vals[i + 1] = 1 and vals[i + len] = 1 and list_max(vals[i + 1:i + len]) = 1),
esc as (select k, i, 1 len, 1 + greatest(1, ceil(length(bin(vals[i + 1] - 1)) / 8.0)::bigint) cost from win where len = 1),
edge as materialized (select * from hit union all select * from ones union all select * from esc),
best as materialized (select k, i, max(len) len, arg_max(cost, len * 100 - cost) cost from edge group by k, i),
hop as (select k, 0::bigint i, 0::bigint units from fb union all select h.k, h.i + e.len, h.units + e.cost from hop h join best e on e.k = h.k and e.i = h.i where h.i < 256),
greedy as (select stream, list_id, block_no, max(units)::bigint units from hop join fb on fb.k = hop.k group by all),
ends as materialized (select k, i + len e, list({{'s': i, 'c': cost}}) x from edge group by 1, 2),
dp as (select k, 0::bigint i, [0::bigint] costs from fb union all
  select d.k, d.i + 1, list_append(d.costs, list_min(list_transform(x, lambda y: d.costs[y.s + 1] + y.c))::bigint) from dp d join ends on ends.k = d.k and ends.e = d.i + 1),
optimal as (select stream, list_id, block_no, costs[257] units from dp join fb on fb.k = dp.k where i = 256)"""


for _method in ("greedy", "optimal"):
    add(f"parse_{_method}", partial(parsed, "O", _method), f"with recursive {parse_sql('O')} select * from {_method}")
add("parse_gain", lambda s, d: M.parse_gain(parsed("Q", "greedy", s, d), parsed("Q", "optimal", s, d)),
    f"""with recursive {parse_sql('Q')} select stream, sum(g.units)::bigint greedy_units, sum(o.units)::bigint optimal_units, sum(g.units - o.units)::bigint saved
from greedy g join optimal o using (stream, list_id, block_no) group by stream""")
add("parse_no_runs", partial(parsed, "O", "greedy", book=lambda b: K.Book(b.b, b.width, b.size, b.targets, runs=[])), f"with recursive {Q.parse('O', runs=False)} select * from un")
add("parse_one_escape", partial(parsed, "O", "greedy", book=lambda b: K.Book(b.b, b.width, b.size, b.targets, escapes=1)), f"with recursive {Q.parse('O')} select * from un")
add("parse_escape_only", partial(parsed, "O", "greedy", book=lambda b: K.Book(b.b, b.width, b.size, [], runs=[])),
    f"with {T.blocks_sql('O', 256)} select stream, list_id, block_no, list_sum(list_transform(vals, lambda v: 1 + greatest(1, ceil(length(bin(v - 1)) / 8.0)::bigint)))::bigint units from b where n = 256")

# --- complete indexes: what comes back must be the source


def round_trip(name: str, p: I.Params, s: SparkSession, d: str) -> DataFrame:
    return I.restore(I.build(lists(name)(s, d), p))


_ROUND = {
    "greedy": ("Q", {}), "optimal": ("S", {"method": "optimal"}), "volume": ("E", {"score": "volume"}),
    "contexts": ("Q", {"mode": "by_context", "method": "optimal"}), "mixed": ("S", {"mode": "by_context", "b": 16, "narrow": True, "method": "optimal"}),
    "exhaustive": ("E", {"mode": "exhaustive", "b": 16, "narrow": True, "method": "optimal"}), "ones": ("O", {}),
    "b8": ("Q", {"b": 8}), "b12": ("Q", {"b": 12}), "b16": ("Q", {"b": 16}),
    "w4": ("E", {"width": 4}), "w8": ("E", {"width": 8}), "w16": ("E", {"width": 16}),
    "B32": ("E", {"size": 32}), "B64": ("S", {"size": 64}), "B128": ("Q", {"size": 128}),
    "log2": ("Q", {"mode": "by_context", "context": "log2", "method": "optimal"}), "max_median": ("S", {"mode": "by_context", "context": "max_median", "b": 16, "narrow": True, "method": "optimal"}),
    "sampled": ("Q", {"period": 64}), "rectangular": ("Q", {"layout": "rectangular"}), "packed": ("S", {"layout": "packed"}),
    "overlapped": ("Q", {"layout": "overlapped"}), "shared": ("Q", {"layout": "shared", "mode": "by_context"}), "copy_variable": ("Q", {"copy": "variable"}), "copy_constant": ("S", {"copy": "constant"}),
}
for _k, (_n, _p) in _ROUND.items():
    add(f"roundtrip_tdict_{_k}", lambda s, d, n=_n, p=_p: round_trip(n, I.Params(**p), s, d), T.LISTS_SQL[_n])


def text_round_trip(s, d):
    p = P.with_list_id(T.documents(s, d))
    got = I.restore(I.build(p.select("list_id", "d", "f"), I.Params(size=32)))
    return got.join(p.select("list_id", "term").distinct(), "list_id").select("term", "d", "f")


add("roundtrip_tdict_64bit", lambda s, d: round_trip("W", I.Params(b=16, size=64, value_bits=64), s, d), T.LISTS_SQL["W"])
add("postings_news", T.news, T.TERMS_SQL["news"])
add("roundtrip_tdict_text", text_round_trip, T.TERMS_SQL["T"])


def relational(s, d):
    index = I.build(T.quantities(s, d), I.Params())
    book = K.to_frame(s, {(st, 0): own[0] for st, own in index.books.items()})
    full = D.decode_relational(D.units_frame(index.full, index.books), book)
    return B.zip_streams(full.unionByName(registry.decode(index.tails, "interp").select(full.columns)))  # running sums by a window, without Python


add("decode_relational", relational, T.LISTS_SQL["Q"])
add("index_verify", lambda s, d: M.verify(I.build(T.priorities(s, d), I.Params()), T.priorities(s, d)).agg(F.count("*").alias("differing")), "select 0::bigint differing")
add("index_read_list", lambda s, d: I.read_list(indexes.of_lists(s, d, "S"), [7, 42]), f"select * from ({T.LISTS_SQL['S']}) where list_id in (7, 42)")
add("index_read_block", lambda s, d: I.read_list(indexes.of_lists(s, d, "S"), [7], 3000, 9000), f"select * from ({T.LISTS_SQL['S']}) where list_id = 7 and d between 3000 and 9000")
add("index_write_read", lambda s, d: I.restore(indexes.of_lists(s, d, "O")), T.LISTS_SQL["O"])


# --- baselines

_BYTES = {
    "raw32": "4 * len(vals)", "varbyte": "list_sum(list_transform(vals, lambda v: ceil(length(bin(v)) / 7.0)::bigint))",
    "stream_varbyte": "((len(vals) + 3) // 4 + list_sum(list_transform(vals, lambda v: ceil(length(bin(v)) / 8.0)::bigint)))",
    "packed": "(1 + ceil(len(vals) * length(bin(list_max(vals))) / 8.0)::bigint)",
    "gamma": "ceil(list_sum(list_transform(vals, lambda v: 2 * length(bin(v)) - 1)) / 8.0)::bigint",
    "delta": "ceil(list_sum(list_transform(vals, lambda v: 2 * length(bin(length(bin(v)))) - 1 + length(bin(v)) - 1)) / 8.0)::bigint",
    "rice3": "ceil(list_sum(list_transform(vals, lambda v: ((v - 1) >> 3) + 4)) / 8.0)::bigint",
}
_BYTES |= {"masked_varbyte": _BYTES["varbyte"], "group_varint": _BYTES["stream_varbyte"]}


def _pfor_sql(w: str) -> str:
    return f"(2 + ceil(len(vals) * ({w}) / 8.0)::bigint + coalesce(list_sum(list_transform(list_filter(vals, lambda v: (v >> ({w})) > 0), lambda v: 1 + ceil(length(bin(v >> ({w}))) / 7.0)::bigint)), 0))"


_BYTES["pfor"] = _pfor_sql("length(bin(list_sort(vals)[ceil(len(vals) * 90 / 100.0)::int]))")


def sizes(name, s, d):
    rows = B.split_streams(B.cut_both(lists("Q")(s, d))).select("stream", "list_id", registry.SIZE[name](F.col("vals")).cast("bigint").alias("nbytes"))
    return rows.groupBy("stream", "list_id").agg(F.sum("nbytes").alias("nbytes"))


def payload_sizes(name, s, d):
    rows = registry.encode(B.split_streams(B.cut_both(lists("Q")(s, d))), name)
    return rows.groupBy("stream", "list_id").agg(F.sum("nbytes").alias("nbytes"))


for _k in registry.SIZE:
    add(f"size_{_k}", partial(sizes, _k), f"with {T.blocks_sql('Q', 256)} select stream, list_id, sum({_BYTES[_k]})::bigint nbytes from b group by 1, 2" if _k in _BYTES else None)
ORACLE_SQL["size_optpfor"] = f"""with {T.blocks_sql("Q", 256)}, w as (select stream, list_id, block_no, vals, unnest(range(0, 33)) w from b),
s as (select stream, list_id, block_no, min({_pfor_sql("w")}) x from w group by 1, 2, 3) select stream, list_id, sum(x)::bigint nbytes from s group by 1, 2"""
ORACLE_SQL["size_varint_g8"] = f"""with {T.blocks_sql("Q", 256)}, r as (select stream, list_id, list_reduce(list_prepend(8, list_transform(vals, lambda v: ceil(length(bin(v)) / 8.0)::bigint)),
 lambda a, x: case when a % 16 + x <= 8 then a + x else (a // 16 + 1) * 16 + x end) x from b) select stream, list_id, sum(9 * (x // 16))::bigint nbytes from r group by 1, 2"""
for _k in ("word32", "word32_mixed", "word64", "simdsel", "interp", "pef", "pef_uniform", "varbyte_deflate"):
    add(f"size_{_k}", partial(payload_sizes, _k))
for _k, _layouts, _b in (("word32", words.EQUAL_28, 4), ("word32_mixed", words.EQUAL_28 + list(words.MIXED), 4), ("word64", words.EQUAL_60, 8)):
    ORACLE_SQL[f"size_{_k}"] = f"with recursive {Q.words('Q', _layouts, 8 * _b - 4)} select stream, list_id, sum({_b} * words)::bigint nbytes from wn group by 1, 2"
ORACLE_SQL["size_interp"] = f"with recursive {T.blocks_sql('Q', 256)}, {Q.interp('b')} select stream, list_id, sum(nbytes)::bigint nbytes from ipb group by 1, 2"
_ef = "(c * greatest(0, length(bin(u // c)) - 1) + c + (u >> greatest(0, length(bin(u // c)) - 1)) + 1)"
ORACLE_SQL["size_pef_uniform"] = f"""with {T.blocks_sql("Q", 256)},
pp as (select row_number() over () k, stream, list_id, vals, n from b), pq as (select k, stream, list_id, vals, unnest(range(0, n, 64)) i from pp),
pr as (select k, stream, list_id, len(vals[i + 1:i + 64])::bigint c, list_sum(vals[i + 1:i + 64])::bigint u from pq),
ps as (select *, case when c = u then 0 when u <= {_ef} then u else {_ef} end bits, (c << 2) + case when c = u then 0 when u <= {_ef} then 1 else 2 end head from pr),
pt as (select k, stream, list_id, sum(ceil(length(bin(head)) / 7.0)::bigint + ceil(length(bin(u)) / 7.0)::bigint) + ceil(sum(bits) / 8.0)::bigint x from ps group by 1, 2, 3)
select stream, list_id, sum(x)::bigint nbytes from pt group by 1, 2"""


def parquet_sizes(s, d):
    """What Spark users have today: file bytes of the sorted streams under Parquet's own
    encodings (dictionary, run length, delta) and general compressors."""
    import uuid

    from intlists.sources.store import scratch

    rows = written(B.to_streams(T.quantities(s, d)))
    out = None
    for codec in ("uncompressed", "snappy", "zstd", "gzip"):
        for version in ("v1", "v2"):
            path = f"{scratch(s)}/native-{uuid.uuid4().hex}"
            w = rows.repartitionByRange("stream", "list_id", "pos").sortWithinPartitions("stream", "list_id", "pos").select("stream", "v").write.partitionBy("stream").option("compression", codec)
            w.option("parquet.writer.version", version).parquet(path)
            got = s.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).groupBy("stream").agg(F.sum("length").alias("nbytes"))
            got = got.withColumns({"compression": F.lit(codec), "pages": F.lit(version)})
            out = got if out is None else out.unionByName(got)
    return out


add("size_parquet_native", parquet_sizes)


def baseline_round_trip(name, s, d):
    rows = B.split_streams(B.cut_both(lists("Q")(s, d)))
    return B.zip_streams(registry.decode(registry.encode(rows, name), name, documents=True), documents=True)


for _k in registry.CODECS:
    add(f"roundtrip_{_k}", partial(baseline_round_trip, _k), T.LISTS_SQL["Q"])


def clustered_lists(postings, size=256):
    """Payload rows and the bytes of references; lists and clusters are written once."""
    rows = written(postings)
    own = written(registry.clusters(rows))
    return registry.clustered(rows, size, own), registry.reference_sizes(rows, size, own)


def cut_once(postings, size=256):
    """Full blocks and tails, of blocks that are written once."""
    rows = B.split_streams(written(B.cut_both(postings, size)))
    return rows.where(F.col("n") == size), rows.where(F.col("n") < size)


def ans_round_trip(s, d):
    full, tails = cut_once(T.suppliers(s, d))
    models = registry.entropy_models(full)
    back = registry.entropy_decode(registry.entropy_encode(full, models), models, 256, documents=True)
    return B.zip_streams(back.unionByName(registry.decode(registry.encode(tails, "interp"), "interp", documents=True)), documents=True)


def ans_sizes(s, d):
    """Full blocks under the models, tails as everywhere, and the models apart."""
    full, tails = cut_once(T.suppliers(s, d))
    models = registry.entropy_models(full)
    rows = registry.entropy_encode(full, models).unionByName(registry.encode(tails, "interp"))
    paid = {st: registry.model_bytes({k: f for k, f in models.items() if k[0] == st}) for st in ("docids", "freqs")}
    own = F.when(F.col("stream") == "docids", paid["docids"]).otherwise(paid["freqs"]).cast("bigint")
    return rows.groupBy("stream").agg(F.sum("n").alias("ints"), F.sum("nbytes").alias("nbytes")).withColumn("models", own)


add("roundtrip_ans_ctx", ans_round_trip, T.LISTS_SQL["S"])
add("size_ans_ctx", ans_sizes)
add("roundtrip_clustered_ef", lambda s, d: registry.clustered_decode(clustered_lists(T.quantities(s, d))[0]), f"select list_id, d from ({T.LISTS_SQL['Q']})")


def clustered_sizes(s, d):
    """Bytes of lists, and apart those of the clusters' references (list_id: the cluster)."""
    coded, references = clustered_lists(T.quantities(s, d))
    own = coded.groupBy("list_id").agg(F.sum("nbytes").alias("nbytes"))
    shared = references.select(F.lit("reference").alias("part"), F.col("cluster").alias("list_id"), "nbytes")
    return own.select(F.lit("list").alias("part"), "list_id", "nbytes").unionByName(shared)


add("size_clustered_ef", clustered_sizes)


def memoryless_books(full):
    return {st: {0: K.Book(8, 16, 256, likeliest(full.where(F.col("stream") == st), 256 - K.n_escapes(8)), runs=[])} for st in ("docids", "freqs")}


def memoryless_index(s, d):
    """Blocks parsed with a memoryless source's dictionary, b bits a code, escapes for the rest."""
    rows = B.split_streams(written(B.cut_both(T.priorities(s, d))))
    books = memoryless_books(rows.where("n = 256"))
    return B.zip_streams(D.decode(E.encode(rows, books), books, documents=True), documents=True)


def memoryless_sizes(s, d):
    rows = B.split_streams(written(B.cut_both(T.priorities(s, d))))
    books = memoryless_books(rows.where("n = 256"))
    return M.total_size(I.Index(I.Params(layout="rectangular"), books, E.encode(rows, books)))


add("size_memoryless_dict", memoryless_sizes)
add("roundtrip_memoryless_dict", memoryless_index, T.LISTS_SQL["O"])

# --- column functions

add("fn_gaps_prefix", lambda s, d: B.cut_both(T.quantities(s, d), 64).select("list_id", "block_no", joined(C.prefix_sum("gaps", F.col("base"))).alias("docs"),
    joined(C.gaps(C.prefix_sum("gaps", F.col("base")))).alias("again")),
    f"with {T.ranked_sql('Q')} select list_id, (rn - 1) // 64 block_no, string_agg(d::varchar, ',' order by d) docs, string_agg((case when (rn - 1) % 64 = 0 then d else gap end)::varchar, ',' order by d) again from g group by 1, 2")
add("fn_ones_ahead", lambda s, d: B.cut_both(T.quantities(s, d), 64).select("list_id", "block_no", joined(C.ones_run_ahead("freqs")).alias("ahead")),
    f"""with {T.blocks_sql("Q", 64)}, pl as (select list_id, block_no, vals, unnest(range(1, n + 1)) i from b where stream = 'freqs'),
o as (select list_id, block_no, i, coalesce(nullif(list_position(list_transform(vals[i:], lambda x: x <> 1), true), 0) - 1, len(vals) - i + 1) k from pl)
select list_id, block_no, string_agg(k::varchar, ',' order by i) ahead from o group by 1, 2""")

# --- measures with exact SQL

add("value_profile", lambda s, d: M.value_profile(B.to_streams(T.quantities(s, d))), f"with x as ({_streams}) select stream, v, count(*) n from x group by 1, 2")
add("entropy_values", lambda s, d: M.value_entropy(B.to_streams(T.suppliers(s, d))),
    f"""with {T.ranked_sql("S")}, x as (select 'docids' stream, gap v from g union all select 'freqs', f from g), c as (select stream, v, count(*) c from x group by 1, 2),
t as (select *, sum(c) over (partition by stream) n from c) select stream, sum(c)::bigint n, round(sum(-c * log2(c / n)) / sum(c), 6) bits from t group by 1""")
add("tail_share", lambda s, d: B.split_streams(B.cut_both(T.quantities(s, d))).groupBy("stream").agg(F.sum("n").alias("ints"), F.sum(F.when(F.col("n") < 256, F.col("n")).otherwise(0)).alias("in_tails")),
    f"with {T.blocks_sql('Q', 256)} select stream, sum(n)::bigint ints, sum(case when n < 256 then n else 0 end)::bigint in_tails from b group by 1")
add("entropy_codes", lambda s, d: M.entropy_bits(D.units_frame((x := I.build(T.quantities(s, d), I.Params())).full, x.books)),
    f"""with recursive {Q.parse("Q")}, n as (select stream, count(*) n from used group by stream, kind, len, target, cost), t as (select *, sum(n) over (partition by stream) t from n)
select stream, sum(n)::bigint codes, round(sum(-n * log2(n / t)), 3) bits from t group by stream""")
add("ints_per_code", lambda s, d: M.ints_per_code(I.build(T.quantities(s, d), I.Params())),
    f"""with recursive {Q.parse("Q")} select stream, round(sum(case when kind = 'escape' then 1 else len end) / count(*), 6) m, round(sum(case when kind = 'escape' then 1 else len end) / sum(cost), 6) m_units from used group by stream""")
_parts = f"""with recursive {Q.parse("Q")}, {Q.interp("(select * from b where n < 256)")}, {Q.packed_bytes(8)},
size_of as (select stream, 'full' part, sum({Q.nbytes(8)})::bigint nbytes, count(*) blocks from un group by stream union all select stream, 'tail', sum(nbytes)::bigint, count(*) from ipb group by stream),
parts as (select stream, part, nbytes from size_of union all select stream, 'access', 8 * sum(blocks)::bigint from size_of group by stream union all select stream, 'dictionary', dictionary from book)"""
add("total_size", lambda s, d: M.total_size(I.build(T.quantities(s, d), I.Params())),
    f"{_parts.replace('parts as (', 'parts0 as (')}, parts as (select stream, part, sum(nbytes)::bigint nbytes from parts0 group by 1, 2) select stream, part, sum(nbytes)::bigint nbytes from parts group by rollup (stream, part)")
add("bits_per_int", lambda s, d: M.bits_per_int(I.build(T.quantities(s, d), I.Params())),
    f"""{_parts}, n as (select stream, sum(n)::bigint ints from b group by stream)
select stream, ints, round(8 * sum(nbytes) filter (part in ('full', 'tail')) / ints, 6) payload_bits, round(8 * sum(nbytes) / ints, 6) total_bits from parts join n using (stream) group by stream, ints""")

# --- retrieval

_T = T.TERMS_SQL["T"]


def text_index(s, d):
    """Builds and stores the index of `documents`, and says what it holds."""
    x = indexes.of_text(s, d)
    return I.table(x, "lists").agg(F.count("*").alias("lists"), F.sum("df").alias("postings"), F.sum("blocks").alias("blocks"))


add("index_text", text_index, f"select count(*) lists, sum(df)::bigint postings, sum((df + 63) // 64)::bigint blocks from (select term, count(*) df from ({_T}) group by term)")


def on_text(f):
    return lambda s, d: f(indexes.of_text(s, d))


add("q_lookup", on_text(lambda x: R.lookup(x, ["the", "la", "license"])), f"select * from ({_T}) where term in ('the', 'la', 'license')")
add("q_and", on_text(lambda x: R.all_of(x, ["the", "of", "license"])), f"select d from ({_T}) where term in ('the', 'of', 'license') group by d having count(*) = 3")
add("q_or", on_text(lambda x: R.any_of(x, ["license", "apache"])), f"select distinct d from ({_T}) where term in ('license', 'apache')")
add("q_without", on_text(lambda x: R.without(x, ["license"], ["apache"])), f"with p as ({_T}) select distinct d from p where term = 'license' and d not in (select d from p where term = 'apache')")
add("q_next_geq", on_text(lambda x: R.next_geq(x, "license", 400)), f"select * from ({_T}) where term = 'license' and d >= 400 order by d limit 1")
add("q_vocab", on_text(R.vocabulary), f"select term, count(*) df, sum(f)::bigint cf, max(f) max_f from ({_T}) group by term")
add("q_block_ranges", on_text(R.block_ranges),
    f"with p as (select *, (row_number() over (partition by term order by d) - 1) // 64 block_no from ({_T})) select term, block_no, min(d) lo, max(d) hi, max(f) max_f from p group by 1, 2")


def ranked(prune, s, d):
    return R.top_k(indexes.of_text(s, d), ["the", "license", "gnu", "la"], 10, prune)


_topk = f"""with p as ({_T}), q as (select * from p where term in ('the', 'license', 'gnu', 'la')),
w as (select term, floor(round(1000 * log2((select count(*) from documents)::double / count(*)), 6))::bigint w from q group by term)
select d, sum(f * w)::bigint score from q join w on w.term = q.term group by d order by score desc, d limit 10"""
add("q_top_k", partial(ranked, False), _topk)
add("q_top_k_pruned", partial(ranked, True), _topk)
add("q_bm25", on_text(lambda x: R.bm25(x, ["license", "gnu", "la"], 10, indexes.lengths(x))),
    f"""with p as ({_T}), l as (select d, sum(f) length from p group by d), m as (select avg(length) mean from l), c as (select count(*) n from documents),
i as (select term, ln(1 + (any_value(c.n) - count(*) + 0.5) / (count(*) + 0.5)) idf from p, c where term in ('license', 'gnu', 'la') group by term)
select p.d, round(sum(idf * f * 2.2 / (f + 1.2 * (0.25 + 0.75 * length / mean))), 6) score from p join i on i.term = p.term join l on l.d = p.d, m group by p.d order by score desc, p.d limit 10""")
add("reorder_by_source", lambda s, d: reorder.by_source(T.table(s, d, "documents")), "select doc_id, row_number() over (order by lang, source, doc_id) ord from documents")
add("reorder_by_url", lambda s, d: reorder.by_url(T.table(s, d, "pages")),
    "select page_id, row_number() over (order by regexp_extract(url, '://([^/?#]*)', 1), regexp_extract(url, '://[^/?#]*(.*)$', 1), page_id) ord from pages")


def bisected(s, d):
    return reorder.bisect(written(T.documents(s, d)))


add("reorder_bisect", bisected)
