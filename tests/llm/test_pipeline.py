"""The pipeline on a small corpus against a brute-force version of every stage."""

import hashlib
import random

import numpy as np
from twigsieve import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline
from twigsieve.llm import decontam, secrets
from twigsieve.llm.queries import ORACLES, QUERIES

from test_near_dup import brute as near_brute

LIB = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
WORDS = {"en": "the of and with from this over under thing whole other shore there where mouth".split(), "de": "der die und nicht recht durch macht woche licht zwei mit schon auch oder".split()}
SECRET = "04dbebab91ab85687d33eeaaf9ac699e1188f962"


def build(spark, folder):
    rng = random.Random(6)
    say = lambda lang, k: " ".join(rng.choice(WORDS[lang]) for _ in range(k))
    rows = [(i, say("en" if i % 2 else "de", 40 + i), "en" if i % 2 else "de") for i in range(120)]
    items = [(0, say("en", 20)), (1, say("de", 25))]
    words = rows[7][1].split()
    words[3] = "edit"
    rows += [(200, rows[5][1], "en"), (201, " ".join(words), "en"), (202, say("en", 30) + " " + items[0][1] + " " + say("en", 9), "en"), (203, say("en", 30) + f' token = "{SECRET}" ' + say("en", 8), "en")]
    rows += [(204, None, "en"), (205, "12 34 ;;", "en"), (206, "", None)]
    spark.createDataFrame([(*r, "src", None if r[1] is None else len(r[1])) for r in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(4).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return rows, items


def brute(rows, items):
    """Stage by stage: no letter, not the first of its group, an item within the bound, the masked secret, the library's ids."""
    kept = [(k, t) for k, t, _ in rows if t and any(c.isalpha() for c in t)]
    kept = [(k, t) for (k, t), (_, _, _, first) in zip(sorted(kept), near_brute(sorted(kept))) if first]

    def leaks(t):
        w = decontam.words_of(t)
        names = {x: i for i, x in enumerate(sorted(set(w) | {x for _, s in items for x in decontam.words_of(s)}))}
        num = lambda ws: np.array([names[x] for x in ws])
        return any(decontam.infix_distance(num(decontam.words_of(s)), num(w))[0] <= int(decontam.MAX_EDITS * len(decontam.words_of(s))) for _, s in items)

    kept = [(k, t.replace(SECRET, secrets.MASK)) for k, t in kept if not leaks(t)]
    out = {}
    for k, t in kept:
        ids = LIB.encode(t, add_special_tokens=False).ids
        out[k] = (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    return out


def test_pipeline_equals_brute_force(spark, tmp_path):
    folder = str(tmp_path)
    rows, items = build(spark, folder)
    want = brute(rows, items)
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in corpus_pipeline.run(spark, folder).collect()}
    assert got == want and 203 in got and not {200, 201, 202, 204, 205, 206} & set(got)


def test_stages_keep_columns_and_survive_empty_input(spark, tmp_path):
    folder = str(tmp_path)
    build(spark, folder)
    docs = spark.read.parquet(f"{folder}/documents.parquet").limit(0)
    assert 4 <= len(corpus_pipeline.STAGES) <= 5
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, folder)
        assert out.count() == 0
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_on_hard_rows(spark, tmp_path):
    """Null, empty and long texts, repeated rows and ids, null ids, and columns named like the operators' results."""
    folder = str(tmp_path)
    build(spark, folder)
    say = lambda k, seed: " ".join(random.Random(seed).choices(WORDS["en"], k=k))
    rows = [(1, None), (2, ""), (3, say(30_000, 1)), (4, say(40, 2)), (4, say(40, 2)), (4, say(45, 3)), (None, say(40, 4)), (None, f"{say(40, 5)} token = \"{SECRET}\"")]
    names = ["score", "rejected", "lang_pred", "gone_id", "gone_text", "leaks", "secrets", "redacted", "found", "n_candidates", "key", "first"]
    df = spark.createDataFrame([(k, t, "en", "s", None if t is None else len(t), *[f"own {n}" for n in names]) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{n} string" for n in names))
    want = {"language_id": 6, "near_duplicates": 8, "decontamination": 8, "secret_scan": 8}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, df, folder)
        got = out.collect()
        assert out.columns == df.columns and len(got) == want[name], name
        assert all(r[n] == f"own {n}" for r in got for n in names)
        if name == "secret_scan":
            masked = [r for r in got if secrets.MASK in (r.text or "")]
            assert len(masked) == 1 and SECRET not in masked[0].text and masked[0].n_chars == len(masked[0].text)
    last = corpus_pipeline.STAGES[-1][1](spark, df, folder).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0, r.n_tokens) for r in last)[0] == (False, 1, 0) and len(last) == 8


def test_near_duplicates_with_null_and_repeated_ids(spark, tmp_path):
    say = lambda c: " ".join(f"{c}{k}" for k in range(40))
    near = say("a") + " end"
    rows = [(None, say("a")), (4, say("a")), (None, say("b")), (4, say("c")), (3, say("c")), (3, say("d")), (9, say("e")), (9, say("e") + " end"), (None, say("f")), (None, say("f") + " end"), (5, near), (None, None), (None, "")]
    df = spark.createDataFrame([(*r, "en", "s", None) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted(((r.doc_id, r.text) for r in corpus_pipeline.near_duplicates(spark, df, str(tmp_path)).collect()), key=str)
    e, f = ([t for _, t in got if t and t.startswith(c)] for c in "ef")
    assert len(e) == len(f) == 1  # one text of an id's near copies, too
    assert got == sorted([(4, say("a")), (None, say("b")), (3, say("c")), (3, say("d")), (9, e[0]), (None, f[0]), (None, None), (None, "")], key=str)


def test_registered_queries():
    assert [n for n in range(1, 11) if not any(q.startswith(f"op{n}_") for q in QUERIES)] == [] and set(ORACLES) <= set(QUERIES)
