"""Language identification, toxicity and nearest neighbours: held-out accuracy, recall against brute force, defined cases."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from twigsieve.llm import langid, neighbours, toxicity
from twigsieve.llm.sampling import held_out

SF = "/root/testdata/sf0.01"
WORDS = {
    "aa": ["thin", "whole", "other", "shore", "thing", "there", "where", "mouth"],
    "bb": ["schon", "nicht", "recht", "durch", "macht", "woche", "licht", "zwei"],
}


def text(lang, seed, n=40):
    rng = np.random.default_rng(seed)
    return " ".join(rng.choice(WORDS[lang], n))


def test_languages_on_held_out_rows(spark):
    rows = [(i, text("aa" if i % 2 else "bb", i), "aa" if i % 2 else "bb", "x") for i in range(120)]
    rows += [(900, None, "aa", ""), (901, "", "bb", ""), (902, "12 ;; 34", None, ""), (903, "thing " * 30_000, None, ""), (None, "durch licht", None, ""), (5, rows[5][1], "aa", "")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, score string")
    model = langid.fit(df)
    got = langid.predict(df, model).collect()
    assert len(got) == len(rows)
    by = {r.doc_id: r for r in got}
    for i in range(120):
        assert by[i].lang_pred == ("aa" if i % 2 else "bb") and 0 <= by[i].score <= 1
    assert [by[k].lang_pred for k in (900, 901, 902, 903, None)] == ["und", "und", "und", "aa", "bb"]
    assert by[900].rejected and not by[903].rejected
    assert langid.predict(df.limit(0), model).count() == 0
    nothing = langid.fit(df.limit(0))
    assert {r.lang_pred for r in langid.predict(df, nothing).collect()} == {"und"}


def test_held_out_rule(spark):
    got = {r[0]: r[1] for r in spark.range(200).select("id", held_out(F.col("id"))).collect()}
    assert all(got[i] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in range(200))


def test_subwords_stay_inside_words():
    owner, bucket = langid.subwords(["ab", "abc", "é"])
    alone = [langid.subwords([w])[1] for w in ["ab", "abc", "é"]]
    for k in range(3):
        assert sorted(bucket[owner == k]) == sorted(alone[k])


def toxic_rows(n=400):
    """Insults make texts toxic; one group's name mostly stands in toxic texts, and in some neutral ones."""
    rng = np.random.default_rng(3)
    plain = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(n):
        bad = i % 4 == 0
        words = list(rng.choice(plain, 20))
        if bad:
            words += list(rng.choice(["idiotic", "scummy", "wretched"], 1 if i % 8 else 2)) if i % 12 else []
        if bad or i % 40 == 1:
            words.append("muslim")
        rows.append((i, " ".join(words), int(bad)))
    return rows


def test_counterfactual_term_lowers_false_positives(spark):
    rows = toxic_rows()
    df = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id long, toxic int")
    neutral = spark.createDataFrame([(1000 + i, f"w{i} w{i + 1} muslim w{i + 2}") for i in range(50)], "doc_id long, text string")
    mean = lambda m: float(np.mean([r.score for r in toxicity.predict(neutral, m).collect()]))
    free, held = toxicity.fit(df, labels, lam=0.0), toxicity.fit(df, labels)
    assert mean(held) < 0.5 * mean(free)
    got = {r.doc_id: r.predicted for r in toxicity.predict(df, held).collect()}
    assert all(got[i] for i, t, y in rows if "scummy" in t)


def test_toxicity_defined_cases(spark):
    rows = toxic_rows(80)
    df = spark.createDataFrame([*[(r[0], r[1], 0.5) for r in rows], (500, None, 0.1), (501, "", 0.1), (None, "scummy", 0.2), (502, "w1 " * 40_000 + "scummy", 0.3)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([*[(r[0], r[2]) for r in rows], (0, None), (None, 1), (1, 0)], "doc_id long, toxic int")
    model = toxicity.fit(df, labels)
    got = {r.doc_id: r for r in toxicity.predict(df, model).collect()}
    assert len(got) == 84 and got[500].score == got[501].score and 0 <= got[502].score <= 1
    assert toxicity.predict(df.limit(0), model).count() == 0
    assert {r.score for r in toxicity.predict(df, toxicity.fit(df, labels.limit(0))).collect()} == {0.0}


def brute(rows, queries, k):
    out = {}
    for q in queries:
        v = np.array(rows[q], float)
        d = sorted((float(np.sqrt(((np.array(x, float) - v) ** 2).sum())), i) for i, x in rows.items() if i != q and len(x) == len(v))
        out[q] = d[:k]
    return out


def test_neighbours_against_brute_force(spark):
    v = spark.read.parquet(f"{SF}/embeddings.parquet")
    rows = {r.vec_id: r.embedding for r in v.collect()}
    want = brute(rows, [i for i in rows if i % 100 == 0], 10)
    got = {}
    for r in neighbours.nearest(v, v["vec_id"] % 100 == 0, block=200).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    assert got.keys() == want.keys()
    hits = sum(len({i for _, i, _ in got[q]} & {i for _, i in want[q]}) for q in want)
    assert hits >= 0.9 * 10 * len(want)
    for q in got:
        assert [r for r, _, _ in sorted(got[q])] == list(range(1, 11))
        for _, i, s in got[q]:
            assert s == pytest.approx(float(np.sqrt(((np.array(rows[i], float) - np.array(rows[q], float)) ** 2).sum())), abs=1e-12)


def test_neighbours_defined_cases(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 0.0]), (4, None), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [None, 1.0]), (8, [1.0]), (9, [0.0, 2.0]), (100, [0.0, 1.0]), (None, [1.0, 1.0]), (200, [])]
    df = spark.createDataFrame([(i, v, "x") for i, v in rows], "vec_id long, embedding array<float>, score string")
    got = [(r.query_id, r["rank"], r.vec_id) for r in neighbours.nearest(df, df["vec_id"] % 100 == 0).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1), (0, 2, 2), (0, 3, 100), (0, 4, 9), (100, 1, 9), (100, 2, 0), (100, 3, 1), (100, 4, 2)]
    assert neighbours.nearest(df.limit(0), df["vec_id"] % 100 == 0).count() == 0


def test_neighbours_give_one_answer_for_each_query_id(spark):
    rows = [(100, [1.0, 0.0]), (100, [1.0, 0.0]), (100, [5.0, 5.0]), (1, [1.0, 0.1]), (1, [1.0, 0.1]), (2, [1.0, 0.2]), (3, [1.0, 0.2])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = [(r.query_id, r["rank"], r.vec_id) for r in neighbours.nearest(df, df["vec_id"] % 100 == 0, k=3).orderBy("query_id", "rank").collect()]
    assert got == [(100, 1, 1), (100, 2, 2), (100, 3, 3)]


def test_language_needs_a_letter():
    model = langid.train(["the of and", "der die das"] * 20, ["en", "de"] * 20)
    got, score = langid.Scorer(model).predict(["² ½ ① 12 _", "the and", None, "", "一"])
    assert [g == "und" for g in got] == [True, False, True, True, False] and score[0] == score[2] == score[3] == 0


def test_language_scores_are_calibrated():
    rng = np.random.default_rng(5)
    words = {"a": ["ka", "ko", "ku", "mi", "sa"], "b": ["ba", "bo", "bu", "mi", "sa"]}
    say = lambda k, n: " ".join(rng.choice(words[k], n))
    make = lambda m: [(say(k, int(rng.integers(1, 6))), k) for k in rng.choice(["a", "b"], m)]
    learn, check = make(400), make(400)
    got, score = langid.Scorer(langid.train(*map(list, zip(*learn)))).predict([t for t, _ in check])
    right = np.mean([g == k for g, (_, k) in zip(got, check)])
    assert right > 0.85 and abs(right - float(np.mean(score))) < 0.1


def test_sample_bound_holds_for_repeated_ids(spark):
    from twigsieve.llm.sampling import bounded_sample

    df = spark.createDataFrame([(7 if i < 300 else i, "x" if i % 3 else "y") for i in range(600)] + [(1, None)], "doc_id long, lang string")
    got = {r.lang: (r.n, r.w) for r in bounded_sample(df, "lang", "doc_id", 50).groupBy("lang").agg(F.count("*").alias("n"), F.sum("weight").alias("w")).collect()}
    assert got["x"] == (50, pytest.approx(400)) and got["y"] == (50, pytest.approx(200)) and set(got) == {"x", "y"}
