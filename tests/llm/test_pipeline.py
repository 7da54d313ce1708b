"""The pipeline against a plain version of each stage, on whole small tables."""

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from intlists.llm import packing, quality_fm, quality_rules
from tests.llm.test_neardup import brute
from tests.llm.test_packing import direct
from tests.llm.test_repeats import brute_words

SF = "/root/testdata/sf0.001"
CLASH = "doc_id bigint, text string, lang string, source string, n_chars bigint, kept string, n_words int, score double, row string, uid int, ranges array<int>, `own_kept` string, `Own.Text` string"


def clashing(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), f"k{n}", n, 0.5, "r", 7, [n], "o", "dot") for n, (i, t) in enumerate(rows)], CLASH)


def own_rows(frame):
    """What the columns that no stage may touch say, by the row's number."""
    return {r.n_words: (r.kept, r.score, r.row, r.uid, r.ranges, r.own_kept, r["Own.Text"]) for r in frame.collect()}


def test_edges_of_all_stages(spark):
    words = [f"word{i}" for i in range(90)]
    prose = " ".join(f"the {w} of a day and" + ("\n" if i % 9 == 8 else "") for i, w in enumerate(words))
    other = " ".join(f"it is {w} that was in" for w in reversed(words))
    joint = " ".join(f"shared{i}" for i in range(60))
    texts = [(1, prose), (1, prose), (2, other), (2, prose + " more"), (3, None), (4, ""), (None, prose), (None, None), (5, other + " " + joint), (6, joint + " alone at last"), (7, "x " * 40_000), (4, "")]
    docs, empty = clashing(spark, texts), clashing(spark, [])
    all_own = own_rows(docs)
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    assert labels.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        none = stage(spark, empty, SF)
        assert none.count() == 0 and none.columns == docs.columns, name
        got = stage(spark, docs, SF)
        assert got.columns == docs.columns, name
        own = own_rows(got)
        assert all(all_own[k] == v for k, v in own.items()), name
    steps = dict(corpus_pipeline.STAGES)
    rules = {n for n, (_, t) in enumerate(texts) if t in (prose, other, prose + " more")}
    assert rules <= set(own_rows(steps["quality_rules"](spark, docs, SF))) and not {4, 5, 7, 11} & set(own_rows(steps["quality_rules"](spark, docs, SF)))
    near = own_rows(steps["near_dedup"](spark, docs, SF))
    # One row of 1, of 4 and of 2, which its smaller text stands for; rows without a doc_id stay.
    assert len(near) == len(texts) - 4 and len({0, 1} & set(near)) == 1 and len({5, 11} & set(near)) == 1 and set(range(12)) - set(near) <= {0, 1, 3, 5, 8, 11}  # 5 holds most of 2
    cut = {r.n_words: r for r in steps["substring_dedup"](spark, docs, SF).collect()}
    assert len(cut) == len(texts) and cut[0].text == cut[1].text == prose and cut[6].text == prose and cut[4].text == "" and cut[3].text != prose + " more"
    assert cut[9].text == "alone at last" and cut[9].n_chars == 13 and cut[10].text == texts[10][1]
    packed = steps["best_fit_packing"](spark, docs, SF).toPandas()
    assert len(packed) >= len(texts) and packed.groupby("sequence_id").length.sum().max() <= packing.CAPACITY
    assert sorted(packed.length) == sorted(n for _, t in texts for _, n in packing.cut(len(direct(t or ""))))
    assert steps["best_fit_packing"](spark, empty, SF).count() == 0


def test_without_labels_all_documents_stay(spark, tmp_path):
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = clashing(spark, [(1, "a b c"), (2, None)])
    assert corpus_pipeline.classify(spark, docs, str(tmp_path)).count() == 2


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_classifier", "quality_rules", "near_dedup", "substring_dedup", "best_fit_packing"]
    steps = dict(corpus_pipeline.STAGES)
    rows = {r.doc_id: r for r in docs.collect()}

    one = steps["quality_classifier"](spark, docs, SF).cache()
    model = quality_fm.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    ok = set()
    for k, r in rows.items():
        raw = np.frombuffer(r.text.encode(), np.uint8)
        if model.score(*quality_fm.features(raw, np.array([0, len(raw)])))[0] >= quality_fm.THRESHOLD:
            ok.add(k)
    assert {r.doc_id for r in one.collect()} == ok and one.columns == docs.columns
    labels = spark.read.parquet(f"{SF}/labels.parquet").where("quality = 1")
    assert labels.join(docs, "doc_id").join(one, "doc_id", "left_anti").count() == 0  # clean documents stay

    two = steps["quality_rules"](spark, one, SF).cache()
    judged = {r.doc_id for r in quality_rules.judge(docs).where("kept").collect()}
    assert {r.doc_id for r in two.collect()} == ok & judged

    three = steps["near_dedup"](spark, two, SF).cache()
    want = {d for d, _, _, kept in brute([(r.doc_id, r.text) for r in two.collect()], 80) if kept}
    assert {r.doc_id for r in three.collect()} == want and three.columns == docs.columns

    four = steps["substring_dedup"](spark, three, SF).cache()
    plain = brute_words([(r.doc_id, r.text) for r in three.collect()], 50)
    before = {r.doc_id: r.text for r in three.collect()}
    got = {r.doc_id: r for r in four.collect()}
    assert got.keys() == plain.keys() and four.columns == docs.columns
    for k, (_, removed, kept) in plain.items():
        assert got[k].text == (kept if removed else before[k]) and got[k].n_chars == len(got[k].text)
        assert got[k].source == rows[k].source

    five = steps["best_fit_packing"](spark, four, SF).toPandas()
    assert five.groupby("doc_id").length.sum().to_dict() == {k: len(direct(r.text)) for k, r in got.items()}
    assert five.groupby("sequence_id").length.sum().max() <= packing.CAPACITY

    run = corpus_pipeline.run(spark, SF)
    assert run.count() == len(five) and run.select(F.sum("ids_crc32")).first()[0] == five.ids_crc32.sum()
