import base64
import hashlib
import random
import re

import numpy as np
from intlists import _tokenizer_assets as tokenizers
import pytest
from pyspark.sql import functions as F

from intlists.llm import bpe, license_scan, quality_fm, quality_rules, topk, url_filters

DOCS = "doc_id bigint, text string, row string"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)], DOCS)


# --- byte-level BPE

RANKS = tokenizers.path("byte_bpe_50k.tiktoken")


def test_bpe_round_trip_and_whole_texts(spark):
    rng = random.Random(2)
    parts = ["word", " a", "é", "\n", "  ", "1", "'ll", "😀", "日本", "!", " ", "\t"]
    texts = ["", None, "x" * 300, *("".join(rng.choices(parts, k=40)) for _ in range(200)), "".join(rng.choices(parts, k=60_000))]
    enc = bpe.encoding(RANKS, tokenizers.PATTERN)
    frame = bpe.encode(docs(spark, texts), RANKS, tokenizers.PATTERN)
    back = {r.doc_id: bytes(r.raw) for r in bpe.decode(frame, RANKS, tokenizers.PATTERN).collect()}
    for r in frame.collect():
        text = texts[r.doc_id] or ""
        ids = enc.encode_ordinary(text)
        assert list(r.ids) == ids and r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(text.encode()).hexdigest() and back[r.doc_id] == text.encode()


def test_safe_pieces():
    text = "".join(random.Random(3).choices(["ab", " cd", "  ", "\n ", "é", " 1", "'s x"], k=5000))
    assert "".join(bpe.safe_pieces(text, 50)) == text
    enc = bpe.encoding(RANKS, tokenizers.PATTERN)
    assert [i for p in bpe.safe_pieces(text, 50) for i in enc.encode_ordinary(p)] == enc.encode_ordinary(text)


# --- licenses

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def base_scan(text):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(WORD, t)
    places, labels = [], set()
    for phrase, label in license_scan.PHRASES:
        p = phrase.split()
        for i in range(len(words) - len(p) + 1):
            if words[i : i + len(p)] == p:
                places.append(i)
                labels.add(label)
    return len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(labels))


def test_license_scan(spark):
    rng = random.Random(5)
    parts = ["gnu", "GNU", "general", "public", "license", "apache", "mit", "cc", "by", "ébène", "x", "-", "_", " ", "\n", "MIT License.", "cc-by 4.0", "ü", "licenses"]
    texts = [" ".join(rng.choices(parts, k=rng.randint(0, 40))) for _ in range(300)] + ["", None, "x " * 50_000 + "mit license"]
    fuzzy = "Licensed under the Apch License, Versoin 2.0."
    got = {r.doc_id: r for r in license_scan.scan(docs(spark, [*texts, fuzzy, "Released undr the MIT  Licence"])).collect()}
    for i, t in enumerate(texts):
        r = got[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == base_scan(t)
        assert set(filter(None, r.base_labels.split(","))) <= set(filter(None, r.labels.split(","))) and 0 <= r.score <= 1
    a, b = got[len(texts)], got[len(texts) + 1]
    assert (a.base_labels, a.labels) == ("", "apache") and 0.9 < a.score < 1 and a.spans[0].edits == 4 and (a.spans[0].first_word, a.spans[0].last_word) == (0, 7)
    assert (b.base_labels, b.labels) == ("", "mit")


@pytest.mark.parametrize("k", range(len(license_scan.NOTICES)))
def test_notices_with_all_their_errors_in_different_words(k):
    notice, _, errors = license_scan.NOTICES[k]
    words, hit = notice.split(), 0
    long = [i for i, w in enumerate(words) if len(w) > 2]
    for shift in range(len(long)):
        for keep in range(4):  # which letter of a word goes
            text = list(words)
            for j in range(errors):
                i = long[(shift + j) % len(long)]
                at = (keep + j // len(long)) % len(text[i])
                text[i] = text[i][:at] + text[i][at + 1 :]
            got = {f[0]: f[3] for f in license_scan.fuzzy_notices("lorem ipsum " + " ".join(text) + " dolor")}
            hit += got.get(k, errors + 1) <= errors
    assert hit == 4 * len(long)


def least_edits(notice, text):
    """For each end in `text`, the fewest edits between the notice and any stretch that ends there."""
    row = list(range(len(notice) + 1))
    out = [row[-1]]
    for c in text:
        last, row = row, [0]
        for j, x in enumerate(notice, 1):
            row.append(min(last[j - 1] + (x != c), last[j] + 1, row[j - 1] + 1))
        out.append(row[-1])
    return out


def test_notices_against_plain_edit_distances():
    """A notice is found if and only if some stretch is within its edits; spans tell true edits."""
    rng = random.Random(12)
    seen = missed = 0
    for n in range(600):
        k = rng.randrange(len(license_scan.NOTICES))
        notice, _, errors = license_scan.NOTICES[k]
        text = list(notice)
        for _ in range(rng.randint(0, errors + 2)):
            at, kind = rng.randrange(len(text)), rng.random()
            if kind < 0.34 and len(text) > 1:
                del text[at]
            elif kind < 0.67:
                text[at] = rng.choice("abdelnsté7")
            else:
                text.insert(at, rng.choice("abdelnsté7 "))
        text = " ".join((" ".join(rng.choices(["lorem", "the", "gnu", "license", "by"], k=rng.randint(0, 6))) + " " + "".join(text) + " " + rng.choice(["", "dolor sit", "public license"])).split())
        found = license_scan.fuzzy_notices(text)
        for j, (other, _, bound) in enumerate(license_scan.NOTICES):
            best = min(least_edits(other, text))
            own = [f for f in found if f[0] == j]
            assert bool(own) == (best <= bound), (other, text)
            for _, a, b, edits in own:
                assert min(least_edits(other, text[a:b])) <= least_edits(other, text[a:b])[-1] <= edits <= bound
            seen += bool(own)
            missed += best > bound
    assert seen > 300 and missed > 300


def test_labels_and_spans_of_documents(spark):
    """Labels are the base ones and those of the notices found; spans name their words; edits count characters."""
    rng = random.Random(13)
    fill = ["lorem", "ébène", "MIT", "x9", "été"]
    texts = []
    for n, (notice, _, errors) in enumerate(license_scan.NOTICES * 3):
        words = notice.split()
        at = rng.choice([i for i, w in enumerate(words) if len(w) > 2])
        words[at] = words[at][:1] + "é" + words[at][2:]  # one character, two bytes
        texts.append(" ".join(rng.choices(fill, k=n % 7)) + " - " + "  ".join(words).upper().replace("É", "é") + "! " + " ".join(rng.choices(fill, k=3)))
    for r in license_scan.scan(docs(spark, texts)).collect():
        notice, label, _ = license_scan.NOTICES[r.doc_id % len(license_scan.NOTICES)]
        own = next(x for x in r.spans if x.notice == notice)
        before = len(re.findall(WORD, texts[r.doc_id].split(" - ")[0].lower()))
        assert own.edits == 1 and (own.first_word, own.last_word) == (before, before + len(notice.split()) - 1)
        known = {lab for n, lab, _ in license_scan.NOTICES if n in {x.notice for x in r.spans}}
        assert set(filter(None, r.labels.split(","))) == known | set(filter(None, r.base_labels.split(","))) and label in known
        assert r.score == max([float(bool(r.base_labels))] + [round(1 - x.edits / len(x.notice), 6) for x in r.spans])


# --- quality rules

def test_quality_rules(spark):
    rng = random.Random(6)
    texts = [" ".join(rng.choices(["the", "a", "bc", "#x", "é\n", "\n\n"], k=rng.randint(0, 60))) for _ in range(200)]
    texts += ["", None, "the cat sat " * 40_000, "one two\none two\none two"]
    for r in quality_rules.judge(docs(spark, texts)).collect():
        t = texts[r.doc_id] or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        wins = {}
        for i in range(len(w) - 7):
            wins.setdefault(tuple(w[i : i + 8]), []).append(i)
        again = {j for at in wins.values() if len(at) > 1 for i in at for j in range(i, i + 8)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert r.n_words == len(w) and r.word_chars == sum(map(len, w)) and r.n_symbols == len(re.findall(r"[#*$%&|<>]", t))
        assert r.n_dup_lines == len(lines) - len(set(lines)) and r.n_repeat_words == len(again)
        assert r.base_failed == (len(w) < 20 or 100 * len(again) > 30 * len(w)) and not (r.base_failed and r.kept)
    assert set(quality_rules.kept_documents(docs(spark, texts)).columns) == {"doc_id", "text", "row"}
    assert quality_rules.judge(docs(spark, [])).count() == 0


def test_native_plans_have_no_python(spark):
    for frame in (quality_rules.judge(docs(spark, ["a"])), url_filters.judge_urls(spark.createDataFrame([(1, "http://a.net/x")], "page_id bigint, url string"))):
        plan = frame._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


# --- url filters

def test_url_rules(spark):
    urls = {
        "http://A.b.NET/x": ("a.b.net", "/x", "net/", "block"), "https://m.example.net/en/5?q#f": ("m.example.net", "/en/5", "example.net/en/", "allow"),
        "http://example.com/de/": ("example.com", "/de/", "example.com/de/", "block"), "x://net": ("net", "", None, None), "http://aexample.com/de/": ("aexample.com", "/de/", None, None),
        "no scheme": ("", "", None, None), None: ("", "", None, None), "a://b://c/d": ("b:", "//c/d", None, None), "": ("", "", None, None), "http://x.org/fr/a": ("x.org", "/fr/a", "org/fr/", "allow"),
    }
    rows = [(i, u, "k") for i, u in enumerate(urls)]
    got = {r.page_id: r for r in url_filters.judge_urls(spark.createDataFrame(rows * 2, "page_id bigint, url string, host string")).collect()}
    for (i, u, _), (host, path, rule, verdict) in zip(rows, urls.values()):
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule), u
        assert verdict is None or got[i].verdict == verdict
    assert url_filters.judge_urls(spark.createDataFrame([], "page_id bigint, url string")).count() == 0


def test_deep_branches_are_judged_apart(spark):
    rules = (("block", "bad.com", "/a/b/c/d/ads/"), ("allow", "bad.com", "/a/b/c/d/news/"))
    words = [f"{'abcdefghijklmnopqrstuvwxyz'[i % 26]}{'k' * (i // 26)}" for i in range(60)]
    long = "/".join("abcdefghij") + "/deep"
    urls = [f"http://bad.com/a/b/c/d/{kind}/x{w}" for kind in ("ads", "news") for w in words] + [f"http://long.com/{long}/{w}/end" for w in words] + ["http://long.com/" + "z/" * 300]
    frame = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id bigint, url string")
    got = {urls[r.page_id]: (r.verdict, r.template) for r in url_filters.judge_urls(frame, rules=rules).collect()}
    assert len(got) == len(urls)
    for w in words:
        assert got[f"http://bad.com/a/b/c/d/ads/x{w}"] == ("block", "/a/b/c/d/ads/*") and got[f"http://bad.com/a/b/c/d/news/x{w}"] == ("allow", "/a/b/c/d/news/*")
        assert got[f"http://long.com/{long}/{w}/end"] == ("allow", f"/{long}/*/end")
    assert got["http://long.com/" + "z/" * 300] == ("allow", "/z" * 300)


def test_template_tree_rejects_impure_branches(spark):
    rules = (("block", "bad.com", "/ads/x"), ("allow", "bad.com", "/news/x"))
    urls = [f"http://bad.com/ads/x{'abcdefghijklmnopqrstuvwxyz'[i % 26]}{'k' * (i // 26)}" for i in range(60)] + ["http://bad.com/ads/other", "http://bad.com/news/other"] + [f"http://bad.com/news/x/{i}" for i in range(60)]
    got = {r.url: r.verdict for r in url_filters.judge_urls(spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id bigint, url string"), rules=rules).join(
        spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id bigint, url string"), "page_id").collect()}
    assert got["http://bad.com/ads/other"] == "block" and got["http://bad.com/news/other"] == "allow"


def test_sql_says_the_same_of_deep_paths(spark):
    import duckdb

    rng = random.Random(14)
    parts = ["a", "b", "c1", "*", "ads", "de", "fr", ""] + [f"w{chr(97 + i % 26)}{'k' * (i // 26)}" for i in range(80)]
    urls = [f"http://{rng.choice(['x.com', 'example.com', 'y.net', 'z.org'])}/" + "/".join(rng.choices(parts[:8], k=rng.randint(0, 9)) + [rng.choice(parts)] * rng.randint(0, 1)) for _ in range(3000)]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate([*urls, "", None])], "page_id bigint, url string")
    got = sorted(tuple(r) for r in url_filters.judge_urls(pages).select("page_id", "host", "path", "rule", "verdict", "template").collect())
    db = duckdb.connect()
    db.register("pages", pages.toArrow())
    want = db.execute(f"select page_id, host, path, rule, verdict, template from ({url_filters.ORACLE_SQL['op8_url_filters']}) order by 1").fetchall()
    assert got == want and len({t[-1].count("/") for t in got}) > 8 and any("/*" in t[-1] for t in got)


# --- exact top-k

@pytest.mark.parametrize("d", [1, 7, 64])
def test_top_k_against_brute_force(spark, d):
    rng = np.random.default_rng(d)
    x = rng.normal(0, 1, (700, d)) * rng.exponential(1, (700, 1))
    x[50:350] = x[50]  # a third of equal vectors
    rows = [(i, [float(v) for v in r], 0) for i, r in enumerate(x)]
    rows += [(9001, None, 0), (9002, [float("nan")] * d, 0), (9003, [None] * d, 0), (9100, [float("inf")] * d, 1), (None, [1.0] * d, 0)]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, norm int").repartition(5)
    got = {}
    for r in topk.top_k(frame, F.col("vec_id") % 10 == 0).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    whole = np.floor(1024 * x).astype(np.int64)
    assert sorted(got) == list(range(0, 700, 10))
    for q in got:
        s = whole @ whole[q]
        best = sorted((i for i in range(700) if i != q), key=lambda i: (-s[i], i))[:10]
        assert sorted(got[q]) == [(k + 1, i, int(s[i])) for k, i in enumerate(best)]


def test_many_query_blocks_and_slices(spark, monkeypatch):
    rng = np.random.default_rng(3)
    x = rng.normal(0, 1, (500, 8))
    frame = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id bigint, embedding array<double>")
    monkeypatch.setattr(topk, "QUERY_BLOCK", 40)
    monkeypatch.setattr(topk, "BOUNDS", 1000)
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk.top_k(frame, F.col("vec_id") % 4 == 0, k=3).collect()}
    whole = np.floor(1024 * x).astype(np.int64)
    assert len(got) == 3 * 125
    for q in range(0, 500, 4):
        s = whole @ whole[q]
        for k, i in enumerate(sorted((i for i in range(500) if i != q), key=lambda i: (-s[i], i))[:3]):
            assert got[q, k + 1] == (i, int(s[i]))


def test_top_k_edges(spark):
    schema = "vec_id bigint, embedding array<float>"
    assert topk.top_k(spark.createDataFrame([], schema), F.col("vec_id") % 2 == 0).count() == 0
    few = topk.top_k(spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0]), (2, [])], schema), F.col("vec_id") == 0).collect()
    assert [(r.rank, r.vec_id, r.score) for r in sorted(few, key=lambda r: r.rank)] == [(1, 1, 1024 * 1024), (2, 2, 0)]


# --- quality classifier

def test_machine_scores_as_its_definition():
    rng = np.random.default_rng(0)
    m = quality_fm.Machine()
    m.trained, m.w0, m.w, m.v = True, 0.3, rng.normal(size=quality_fm.COLUMNS), rng.normal(size=(quality_fm.COLUMNS, quality_fm.RANK))
    col, val = np.array([1, 5, 9, 700]), rng.normal(size=4)
    z = m.w0 + (m.w[col] * val).sum() + sum(m.v[col[i]] @ m.v[col[j]] * val[i] * val[j] for i in range(4) for j in range(i))
    assert m.score(np.array([0, 4]), col, val)[0] == pytest.approx(1 / (1 + np.exp(-z)))


def test_classifier_learns_and_holds_out(spark):
    rng = random.Random(8)
    good, bad = ["clean prose of the day"], ["BUY!! NOW!! $$$ %%% ###"]
    texts = [" ".join(rng.choices((good if i % 3 else bad)[0].split(), k=40)) for i in range(900)] + ["", None]
    df = docs(spark, texts)
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(900)], "doc_id bigint, quality int, toxic int")
    model = quality_fm.train(df, labels)
    got = quality_fm.score(df, model).withColumn("held", quality_fm.held_out(F.col("doc_id"))).collect()
    held = [r for r in got if r.held and r.doc_id < 900]
    assert len(got) == 902 and len(held) > 100
    assert all((r.score >= 0.3) == (r.doc_id % 3 > 0) for r in held)
    assert quality_fm.kept_documents(df, model).columns == df.columns
    clash = df.withColumnRenamed("row", "Score")
    assert quality_fm.kept_documents(clash, model).columns == clash.columns
    long = docs(spark, [good[0] * 40_000, bad[0] * 40_000])
    assert [r.score >= 0.3 for r in quality_fm.score(long, model).orderBy("doc_id").collect()] == [True, False]
    untrained = quality_fm.train(df, labels.where("quality = 1"))
    assert {r.score for r in quality_fm.score(df.limit(3), untrained).collect()} == {0.5}
    assert quality_fm.score(docs(spark, []), model).count() == 0


def test_ranks_file_is_read_whole():
    with open(RANKS, "rb") as f:
        assert len({base64.b64decode(x.split()[0]) for x in f}) == 50_256
