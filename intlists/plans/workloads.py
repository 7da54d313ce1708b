"""The paper's experiment workloads on the given tables, as measure rows."""

from __future__ import annotations

import time
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.baselines import registry
from intlists.operators import blocks as B
from intlists.operators import codebook as K
from intlists.operators import decode as D
from intlists.operators import encode as E
from intlists.operators import index as I
from intlists.operators import layout as L
from intlists.operators import measures as M
from intlists.operators import parse, reorder, sampling, select
from intlists.operators import postings as P
from intlists.plans import tables as T
from intlists.sources.store import written

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
STREAMS = ("docids", "freqs")
TDICT = ("tdict_frequency", "tdict_volume", "tdict_optimal")


def add(key: str, f, sql: str | None = None) -> None:
    QUERIES[key] = f
    if sql is not None:
        ORACLE_SQL[key] = sql


def source(name: str, s, d) -> DataFrame:
    """Postings of a named source, list ids hashed for texts, written once."""
    if name in T.LISTS:
        return written(T.LISTS[name](s, d))
    made = {"T": T.documents, "pages": T.pages, "turns": T.turns}[name](s, d)
    return written(P.with_list_id(made).select("list_id", "d", "f"))


# --- collections

_SOURCES = ("Q", "S", "O", "E", "P")


def collection_stats(s: SparkSession, d: str) -> DataFrame:
    out = None
    for name in _SOURCES:
        rows = M.collection(T.LISTS[name](s, d)).withColumn("source", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    for name, make in (("T", T.documents), ("pages", T.pages), ("turns", T.turns), ("news", T.news)):
        out = out.unionByName(M.collection(make(s, d).withColumnRenamed("term", "list_id")).withColumn("source", F.lit(name)))
    return out


add("w_collection_stats", collection_stats, " union all ".join(
    [f"select '{n}' source, count(distinct list_id) lists, count(*) postings, count(distinct d) documents from ({T.LISTS_SQL[n]})" for n in _SOURCES]
    + [f"select '{n}' source, count(distinct term) lists, count(*) postings, count(distinct d) documents from ({T.TERMS_SQL[n]})" for n in ("T", "pages", "turns", "news")]))


def measured(index: I.Index) -> dict[str, tuple[int, int, int, int]]:
    """stream -> integers, payload bytes of full blocks, of tails, dictionary bytes. At most four rows come back."""
    out = {s: [0, 0, 0, I.dictionary_bytes(index.books[s], index.params.layout)] for s in index.books}
    for r in M.payload_sizes(index).collect():
        out[r.stream][0] += r.ints
        out[r.stream][1 if r.part == "full" else 2] += r.nbytes
    return {s: tuple(v) for s, v in out.items()}


def param_grid(s, d, name="Q", size=256):
    """Widths of codes and targets, by volume: bytes of payload, tails, dictionary, block access, and all together."""
    cut = written(B.cut_both(source(name, s, d), size))
    blocks = B.split_streams(cut)
    full, tails = blocks.where(F.col("n") == size), blocks.where(F.col("n") < size)
    in_tails = {r.stream: (r.n, r.b) for r in registry.encode(tails, "interp").groupBy("stream").agg(F.sum("n").alias("n"), F.sum("nbytes").alias("b")).collect()}
    access = M.ACCESS * cut.count()
    counts = written(sampling.count_targets(full, 16, size=size))
    grid = [(b, width) for b in (8, 12, 16) for width in (4, 8, 16)]
    books = [I.train(full, I.Params(b=b, width=width, size=size, score="volume"), counts) for b, width in grid]
    rows = []
    for r in E.sizes(full, [{stream: x[0] for stream, x in own.items()} for own in books]).orderBy("number", "stream").collect():
        n, tail = in_tails.get(r.stream, (0, 0))
        book = I.dictionary_bytes(books[r.number][r.stream], "packed")
        rows.append((name, *grid[r.number], r.stream, r.ints + n, r.nbytes, tail, book, access, r.nbytes + tail + book + access))
    return s.createDataFrame(rows, "source string, b int, width int, stream string, ints bigint, payload bigint, tails bigint, dictionary bigint, access bigint, total bigint")


for _n in "QOE":
    add(f"w_param_grid_{_n.lower()}", partial(param_grid, name=_n))
add("w_param_grid_text", partial(param_grid, name="T", size=32))


def codec_sizes(s, d, name="Q", size=256) -> DataFrame:
    """Bits an integer of every codec on both streams; dictionaries, models and cluster
    references apart. The target dictionary at b = 16 and, beside it, b = 8."""
    postings = source(name, s, d)
    cut = written(B.cut_both(postings, size))
    rows = B.split_streams(cut)
    full, tails = rows.where(F.col("n") == size), rows.where(F.col("n") < size)
    made = [(r.stream, r.ints, r.nbytes, r.codec, 0) for r in registry.sizes(rows, registry.CODECS).collect()]
    counts = written(sampling.count_targets(full, I.Params.width, size=size))
    for b in (16, 8):
        trained = {score: I.train(full, I.Params(size=size, b=b, score=score), counts) for score in ("frequency", "volume")}
        for codec, p in (("tdict_frequency", {}), ("tdict_volume", {"score": "volume"}), ("tdict_optimal", {"method": "optimal"})):
            p = I.Params(size=size, b=b, **p)
            books = trained[p.score]
            for stream, (n, own, tail, book) in measured(I.Index(p, books, E.encode(rows, books, p.mode, p.method))).items():
                made.append((stream, n, own + tail, f"{codec}_b{b}", book))
    clusters = written(registry.clusters(postings))
    paid, n = registry.clustered_sizes(postings, size, clusters).agg(F.sum("nbytes"), F.sum("n")).first()
    made.append(("docids", n, paid, "clustered_ef", registry.reference_sizes(postings, size, clusters).agg(F.coalesce(F.sum("nbytes"), F.lit(0))).first()[0]))
    if not full.isEmpty():
        models = registry.entropy_models(full)
        ans = registry.entropy_encode(full, models).unionByName(registry.encode(tails, "interp"))
        for r in ans.groupBy("stream").agg(F.sum("n").alias("ints"), F.sum("nbytes").alias("nbytes")).collect():
            made.append((r.stream, r.ints, r.nbytes, "ans_ctx", registry.model_bytes({k: f for k, f in models.items() if k[0] == r.stream})))
    out = s.createDataFrame(made, "stream string, ints bigint, nbytes bigint, codec string, dictionary bigint")
    return out.select("codec", "stream", "ints", "nbytes", "dictionary", F.round(8 * F.col("nbytes") / F.col("ints"), 6).alias("bits_per_int"))


add("w_codec_sizes", codec_sizes)
add("w_codec_sizes_events", partial(codec_sizes, name="E"))
add("w_codec_sizes_text", partial(codec_sizes, name="T", size=32))


# --- the ladder of improvements

LADDER = {
    "greedy": {}, "optimal": {"method": "optimal"}, "contexts": {"method": "optimal", "mode": "by_context"},
    "contexts_log2": {"method": "optimal", "mode": "by_context", "context": "log2"}, "contexts_max_median": {"method": "optimal", "mode": "by_context", "context": "max_median"},
    "widths": {"method": "optimal", "mode": "by_context", "narrow": True}, "exhaustive": {"method": "optimal", "mode": "exhaustive", "narrow": True},
}


def ladder(step: str, s, d, name="Q", b=16):
    base = I.Params(b=b)
    last = step == "entropy"
    index = I.build(source(name, s, d), replace(base, **LADDER["exhaustive" if last else step]), stored=last)
    rows = [(step, st, n, full, tail, book) for st, (n, full, tail, book) in measured(index).items()]
    if last:
        bound = {r.stream: r.bits for r in M.entropy_bits(D.units_frame(index.full, index.books)).collect()}
        patches = {r.stream: r.u for r in index.full.groupBy("stream").agg(F.sum((F.col("units") - F.col("codes"))).alias("u")).collect()}
        rows = [(st_, st, n, round(bound.get(st, 0) / 8) + patches.get(st, 0) * b // 8, tail, book) for st_, st, n, _, tail, book in rows]
    return s.createDataFrame(rows, "step string, stream string, ints bigint, payload bigint, tails bigint, dictionary bigint")


for _k in (*LADDER, "entropy"):
    add(f"w_ladder_{_k}", partial(ladder, _k))


# --- layouts, copies, decode model, speed

def layouts(s, d, name="S"):
    """Bytes and kernel seconds of the layouts, for one book and for contexts, at b = 16 and b = 8."""
    postings = source(name, s, d)
    rows = []
    for b in (16, 8):
        for label, p in (("x1", I.Params(b=b)), ("contexts", I.Params(b=b, mode="by_context"))):
            index = I.build(postings, p, stored=True)
            for kind in ("rectangular", "packed", "overlapped", *(["shared"] if label == "contexts" else [])):
                timed = M.kernel_seconds(index, kind)
                for stream, own in index.books.items():
                    t = timed[stream]
                    rows.append((b, label, kind, stream, I.dictionary_bytes(own, kind), t["ints"], float(t["seconds"])))
    return s.createDataFrame(rows, "b int, books string, layout string, stream string, nbytes bigint, ints bigint, seconds double")


add("w_layouts", layouts)


def copy_modes(s, d, name="Q"):
    """Symbols copied and used, codes and patches by way of copying, at b = 16 and b = 8."""
    postings, rows = source(name, s, d), []
    for b in (16, 8):
        index = I.build(postings, I.Params(b=b, layout="rectangular"), stored=True)
        for copy in ("variable", "constant", "flat"):
            for stream, t in M.kernel_seconds(index, "rectangular", copy).items():
                rows.append((b, copy, stream, t["ints"], t["codes"], t["patches"], t["copied"], t["used"], float(1e9 * t["seconds"] / max(t["ints"], 1))))
    return s.createDataFrame(rows, "b int, copy string, stream string, ints bigint, codes bigint, patches bigint, symbols_copied bigint, symbols_used bigint, ns_per_int double")


add("w_copy_modes", copy_modes)


def decode_model(s, d, name="Q"):
    """Integers a code, nanoseconds a code, and what they predict against the clock, at b = 16
    and b = 8. As in the published table, a width has one cost a code for both streams."""
    postings = source(name, s, d)
    rows = []
    for b in (16, 8):
        for width in (4, 8, 16):
            index = I.build(postings, I.Params(b=b, width=width, layout="rectangular"), stored=True)
            m = {r.stream: r.m for r in M.ints_per_code(index).collect()}
            timed = M.kernel_seconds(index, "rectangular", "constant")
            cost = 1e9 * sum(t["seconds"] for t in timed.values()) / max(1, sum(t["codes"] for t in timed.values()))
            rows += [(b, width, st, float(m[st]), float(cost), float(M.predict_decode(cost, m[st])), float(1e9 * t["seconds"] / t["ints"])) for st, t in timed.items() if st in m]
    return s.createDataFrame(rows, "b int, width int, stream string, m double, ns_per_code double, predicted double, actual double")


add("w_decode_model", decode_model)
add("w_decode_model_published", lambda s, d: s.createDataFrame(
    [(w, st, c, m, round(M.predict_decode(c, m), 2)) for w, c, ms in ((4, 2.495, (4.25, 5.02)), (8, 4.177, (4.63, 7.05)), (16, 5.342, (4.69, 7.87))) for st, m in zip(STREAMS, ms, strict=True)],
    "width int, stream string, c double, m double, predicted double"),
    "select width, stream, c::double c, m::double m, round(c::double / m::double, 2) predicted from (values (4, 'docids', 2.495, 4.25), (4, 'freqs', 2.495, 5.02), (8, 'docids', 4.177, 4.63), (8, 'freqs', 4.177, 7.05), (16, 'docids', 5.342, 4.69), (16, 'freqs', 5.342, 7.87)) v(width, stream, c, m)")


def codec_speed(s, d, name="S", block=256):
    """Whole-stream decode of full blocks and tails through Spark into nowhere: seconds and
    bytes, by codec and stream. size is the sum of payload, tails, dictionary (books, or
    the models of ans_ctx) and block access. tdict_b16_w16 and _w8 are greedy, those
    with _optimal as in the closing figure."""
    cut = written(B.cut_both(source(name, s, d), block))
    rows = B.split_streams(cut)
    full, tails = rows.where(F.col("n") == block), rows.where(F.col("n") < block)
    points = []

    def point(codec, encoded, book, decode):
        paid = {(r.stream, r.whole): r for r in encoded.groupBy("stream", (F.col("n") == block).alias("whole")).agg(F.sum("nbytes").alias("b"), F.count("*").alias("blocks")).collect()}
        for stream in STREAMS:
            own = [paid[k] for k in ((stream, True), (stream, False)) if k in paid]
            parts = [paid[stream, w].b if (stream, w) in paid else 0 for w in (True, False)] + [book.get(stream, 0), M.ACCESS * sum(r.blocks for r in own)]
            points.append((codec, stream, sum(parts), *parts, M.decode_seconds(decode(encoded.where(F.col("stream") == stream)))))

    for codec in registry.CODECS:
        point(codec, written(registry.encode(rows, codec)), {}, lambda enc, codec=codec: registry.decode(enc, codec))
    models = registry.entropy_models(full)
    both = written(registry.entropy_encode(full, models).unionByName(registry.encode(tails, "interp")))
    back = lambda enc: registry.entropy_decode(enc.where("codec = 'ans_ctx'"), models, block).unionByName(registry.decode(enc.where("codec = 'interp'"), "interp"))
    point("ans_ctx", both, {st: registry.model_bytes({k: f for k, f in models.items() if k[0] == st}) for st in STREAMS}, back)
    for b in (16, 8):
        for width in (16, 8):
            books = I.train(full, I.Params(b=b, width=width, size=block))
            for method in ("greedy", "optimal"):
                enc = written(E.encode(rows, books, "single", method))
                point(f"tdict_b{b}_w{width}" + ("_optimal" if method == "optimal" else ""), enc, {st: I.dictionary_bytes(own, "packed") for st, own in books.items()}, lambda enc, books=books: D.decode(enc, books, "packed", "flat"))
    return s.createDataFrame(points, "codec string, stream string, size bigint, payload bigint, tails bigint, dictionary bigint, access bigint, seconds double")


def both_streams(points):
    """Sizes and seconds of both streams together."""
    return points.groupBy("codec").agg(*[F.sum(c).alias(c) for c in ("size", "payload", "tails", "dictionary", "access", "seconds")])


add("w_codec_speed", codec_speed)
add("w_frontier", lambda s, d: M.frontier(both_streams(codec_speed(s, d))))
add("w_frontier_published", lambda s, d: M.frontier(s.createDataFrame(_PUBLISHED, "codec string, size double, seconds double")))

#: Published sizes (GiB) and summed nanoseconds an integer of both streams, first collection.
#: The dictionary of width 16 with optimal parsing; the size for width 8 is only published
#: for greedy parsing by volume, so its point is an upper bound.
_PUBLISHED = [("interp", 3.86, 15.40), ("pef", 4.16, 6.91), ("optpfor", 4.55, 3.18), ("word32", 5.28, 2.61), ("varbyte", 11.85, 2.09), ("simdsel", 5.59, 2.19),
              ("tdict_w16", 4.25, 1.51), ("tdict_w8", 4.505, 1.35), ("group_varint", 14.48, 1.36), ("varint_g8", 12.77, 1.27)]
ORACLE_SQL["w_frontier_published"] = "with p as (select codec, size::double size, \"seconds\"::double \"seconds\" from (values " + ", ".join(f"('{c}', {a}, {t})" for c, a, t in _PUBLISHED) + \
    ") v(codec, size, \"seconds\")) select * from p where not exists (select 1 from p q where q.size <= p.size and q.\"seconds\" <= p.\"seconds\" and q.codec <> p.codec)"


# --- pictures

def length_profile(s, d, name="E"):
    postings, out = source(name, s, d), None
    for b in (16, 8):
        index = I.build(postings, I.Params(b=b))
        rows = M.length_profile(D.units_frame(index.full, index.books), K.to_frame(s, {(st, 0): own[0] for st, own in index.books.items()})).withColumn("b", F.lit(b))
        out = rows if out is None else out.unionByName(rows)
    return out


def block_map(s, d, name="Q"):
    """The first eight blocks of the longest list in rows of 64, at b = 16: for each gap,
    the length of the code that covers it, and its kind."""
    import numpy as np

    full = B.cut(source(name, s, d))[0].where("stream = 'docids'")
    book = I.train(full, I.Params(b=16))["docids"][0]
    top = full.groupBy("list_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "list_id").first()
    if top is None:  # no list fills a block
        return s.createDataFrame([], "row int, col int, gap bigint, kind string, len int")
    rows = full.where(F.col("list_id") == top.list_id).orderBy("block_no").limit(8).collect()
    vals = np.array([r.vals for r in rows])
    out, lengths = [], book.lengths()
    for i, codes in enumerate(parse.greedy(vals, book)[0]):
        at = 0
        for c in codes.tolist():
            kind = "escape" if c < book.escapes else "run" if c < book.first_target else "target"
            n = 1 if kind == "escape" else int(lengths[c])
            out += [((i * 256 + k) // 64, (i * 256 + k) % 64, int(vals[i, k]), kind, n) for k in range(at, at + n)]
            at += n
    return s.createDataFrame(out, "row int, col int, gap bigint, kind string, len int")


add("w_length_profile", length_profile)
add("w_block_map", block_map)


def sampling_sweep(s, d, name="Q"):
    """Sampled against exhaustive counts: targets found and mean error; and what that costs:
    how many of the chosen targets at b = 8 are those of exact counts, and payload
    bytes under either book."""
    full = written(B.cut(source(name, s, d))[0])
    exact = sampling.count_targets(full, 16)
    p = I.Params()
    best = I.train(full, p)
    paid = lambda books: {r.stream: r.b for r in E.encode(full, books).groupBy("stream").agg(F.sum("nbytes").alias("b")).collect()}
    own, rows = paid(best), []
    for period in (16, 64, 256, 1024):
        books = I.train(full, replace(p, period=period))
        nbytes = paid(books)
        for r in M.sampling_error(sampling.count_targets(full, 16, period), exact).collect():
            same = len(set(books[r.stream][0].targets) & set(best[r.stream][0].targets))
            rows.append((period, r.stream, r.targets, r.found, r.mean_error, len(best[r.stream][0].targets), same, nbytes[r.stream], own[r.stream]))
    return s.createDataFrame(rows, "period int, stream string, targets bigint, found bigint, mean_error double, chosen int, chosen_alike int, nbytes bigint, nbytes_exact bigint")


add("w_sampling_sweep", sampling_sweep)


def adaptive_selection(s, d):
    """Payload bytes of full blocks under books by frequency and by adaptive selection, b = 8, for three sources."""
    rows = []
    for name in ("Q", "E", "O"):
        full = written(B.cut(source(name, s, d))[0])
        p = I.Params()
        room = K.capacity(p.b, p.width, p.size)
        counts = sampling.count_targets(full, p.width)
        books = {"frequency": I.train(full, p)}
        books["adaptive"] = {st: {0: K.Book(p.b, p.width, p.size, select.adaptive(counts.where(F.col("stream") == st), room))} for st in STREAMS}
        for score, own in books.items():
            rows += [(name, score, r.stream, r.n, r.b) for r in E.encode(full, own).groupBy("stream").agg(F.sum("n").alias("n"), F.sum("nbytes").alias("b")).collect()]
    return s.createDataFrame(rows, "source string, score string, stream string, ints bigint, nbytes bigint")


add("w_adaptive", adaptive_selection)


def holdout(s, d, name="Q"):
    """Books trained on even blocks, and sizes of odd blocks under these and under their own."""
    full, _ = B.cut(source(name, s, d))
    even, odd = full.where("block_no % 2 = 0"), full.where("block_no % 2 = 1")
    rows = []

    for label, train in (("held_out", even), ("own", odd)):
        for b in (8, 12):
            books = I.train(train, I.Params(b=b))
            for r in E.encode(odd, books).groupBy("stream").agg(F.sum("n").alias("ints"), F.sum("nbytes").alias("nbytes")).collect():
                rows.append((label, b, r.stream, r.ints, r.nbytes))
    return s.createDataFrame(rows, "books string, b int, stream string, ints bigint, nbytes bigint")


add("w_holdout", holdout)


def reordering(s, d):
    """Under each order of documents: gamma bits of gaps, and bytes of an index built in that
    order (b = 8, blocks of 32, by frequency): full blocks, tails, dictionary."""
    from intlists.functions import columns as C

    docs = T.table(s, d, "documents")
    natural = written(P.with_list_id(T.documents(s, d)))
    orders = {"natural": docs.select("doc_id", (F.col("doc_id") + 1).alias("ord")), "by_source": reorder.by_source(docs)}
    orders["bisect"] = reorder.bisect(natural).select((F.col("d") - 1).alias("doc_id"), "ord")
    rows = []
    for name, order in orders.items():
        p = written(natural.select("list_id", (F.col("d") - 1).alias("doc_id"), "f").join(order, "doc_id").select("list_id", F.col("ord").alias("d"), "f"))
        index = I.build(p, I.Params(size=32))
        gamma = F.aggregate("gaps", F.lit(0).cast("bigint"), lambda a, x: a + 2 * C.bit_length32(x) - 1)
        n, bits = index.cut.agg(F.sum("n"), F.sum(gamma)).first()
        for stream, (_, full, tail, book) in measured(index).items():
            rows.append((name, stream, n, bits, full, tail, book))
    return s.createDataFrame(rows, "order string, stream string, postings bigint, gamma_bits bigint, payload bigint, tails bigint, dictionary bigint")


add("w_reordering", reordering)


def encode_cost(s, d, name="E"):
    """Blocks, how often the kernel parsed one, and seconds of encoding, by mode."""
    full = written(B.cut(source(name, s, d))[0])
    rows = []

    for mode, p in (("single", I.Params(method="optimal")), ("by_context", I.Params(mode="by_context", b=16, narrow=True, method="optimal")), ("exhaustive", I.Params(mode="exhaustive", b=16, narrow=True, method="optimal"))):
        books = I.train(full, p)
        blocks, parses = E.count_parses(full, books, p.mode, p.context).agg(F.count("*"), F.sum("parses")).first()
        began = time.perf_counter()
        E.encode(full, books, p.mode, p.method).write.format("noop").mode("overwrite").save()
        rows.append((mode, blocks, parses, time.perf_counter() - began))
    return s.createDataFrame(rows, "mode string, blocks bigint, parses bigint, seconds double")


add("w_encode_cost", encode_cost)

# --- worked examples

_LETTER = dict(zip("abcd", (1, 2, 3, 4), strict=True))
_PLAIN = ["a", "b", "c", "d", "aa", "aaa", "ab", "aaaa"]
_TARGETS = ["a", "b", "aa", "ab", "ba", "aaaa", "aaab"]


def _of(text: str) -> tuple[int, ...]:
    return tuple(_LETTER[c] for c in text)


def _coded(s, codes, bits):
    return s.createDataFrame([(i, int(c), bits) for i, c in enumerate(codes)], "pos int, code int, bits int")


def _example(text: str, method: str):
    import numpy as np

    book = K.Book(3, 4, len(text), [_of(t) for t in _TARGETS], escapes=1, runs=[])
    return parse.parse(np.array([_of(text)]), book, method)


def _values(codes, bits):
    return "select pos, code, bits from (values " + ", ".join(f"({i}, {c}, {bits})" for i, c in enumerate(codes)) + ") v(pos, code, bits)"


add("w_example_plural", lambda s, d: _coded(s, parse.plural_parse(_of("aaabaabcaaaab"), [_of(t) for t in _PLAIN]), 21), _values([5, 1, 4, 1, 2, 7, 1], 21))
add("w_example_escape", lambda s, d: _coded(s, _example("aaabaabcaaaab", "greedy")[0][0], 20), _values([7, 3, 2, 0, 6, 2], 20))
add("w_example_parses", lambda s, d: s.createDataFrame([(m, int(_example("aadbaaaa", m)[1][0])) for m in ("greedy", "optimal")], "method string, units int"),
    "select method, units from (values ('greedy', 6), ('optimal', 5)) v(method, units)")


def _layout_example(s, d):
    book = K.Book(3, 4, 8, [_of(t) for t in _TARGETS], escapes=1, runs=[])
    rows = []
    for make in (L.packed, L.overlapped):
        lay = make(book)
        rows.append((lay.kind, len(lay.symbols) - 3, sum(lay.target(i) == t for i, t in enumerate(book.targets))))
    return s.createDataFrame(rows, "layout string, symbols int, found int")


add("w_example_layouts", _layout_example, "select layout, symbols, found from (values ('packed', 12, 7), ('overlapped', 6, 7)) v(layout, symbols, found)")
add("w_example_superstring", lambda s, d: s.createDataFrame([("".join("abcd"[x - 1] for x in L.superstring([_of(t) for t in _TARGETS])),)], "text string"), "select 'baaaab' as text")
add("w_example_reserved", lambda s, d: s.createDataFrame([(i, int(n)) for i, n in enumerate(K.Book(16, 16, 256, []).lengths())], "code int, len int"),
    "select code, len from (values (0, 1), (1, 2), (2, 256), (3, 128), (4, 64), (5, 32)) v(code, len)")

