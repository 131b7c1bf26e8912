"""Repeated-substring removal against brute force."""

import hashlib
import random

import numpy as np

from twigsieve.llm import substrings as sub
from twigsieve.llm import suffix_sort


def brute(texts, w=200):
    raws = [(t or "").encode() for t in texts]
    seen = {}
    for i, r in enumerate(raws):
        for j in range(len(r) - w + 1):
            seen.setdefault(r[j : j + w], []).append((i, j))
    gone = [np.zeros(len(r), bool) for r in raws]
    for places in seen.values():
        if len(places) > 1:
            for i, j in places:
                gone[i][j : j + w] = True
    out = []
    for r, g in zip(raws, gone):
        kept = bytes(x for x, y in zip(r, g) if not y)
        out.append((len(r), int(g.sum()), sum(1 for i in range(len(g)) if g[i] and (i == 0 or not g[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


def corpus(seed, n=40):
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("abcdeé") for _ in range(rng.randint(2, 9))) for _ in range(300)]
    say = lambda k: " ".join(rng.choice(vocab) for _ in range(k))
    passages = [say(k) for k in (30, 36, 45, 60, 90)]
    base = say(200)
    texts = []
    for i in range(n):
        parts = [say(rng.randint(0, 60))]
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(passages)
            cut = rng.randint(0, 40)
            parts += [p[cut : len(p) - rng.randint(0, 20)], say(rng.randint(0, 20))]
        texts.append(" ".join(parts))
    for _ in range(5):
        words = base.split(" ")
        words[rng.randrange(200)] = "edit"
        texts.append(" ".join(words))
    return texts + [texts[0], None, "", "x" * 199, "y" * 200, "z" * 201, "ab" * 300, "tail " + "y" * 200, "q" * 100_000]


def rows(spark, texts):
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n int").repartition(3)
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in sub.remove_repeats(df).collect()}


def test_against_brute_force(spark):
    texts = corpus(1)[:-1]
    assert rows(spark, texts) == dict(enumerate(brute(texts)))


def test_hot_anchors(spark, monkeypatch):
    """Every anchor of more than three runs is split by pivots, again and again, with all windows found."""
    monkeypatch.setattr(sub, "GROUP", 3)
    texts = corpus(2)[:-1]
    assert rows(spark, texts) == dict(enumerate(brute(texts)))


def test_edge_of_a_passage_in_many_texts(spark, monkeypatch):
    monkeypatch.setattr(sub, "GROUP", 20)
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8)))
    passage = " ".join(word() for _ in range(70))
    texts = [" ".join([word() for _ in range(40)] + [passage] + [word() for _ in range(40)]) for _ in range(150)]
    texts += [t[90:] for t in texts[::9]]  # some share more than the passage
    assert rows(spark, texts) == dict(enumerate(brute(texts)))


def test_stretches_of_long_texts(spark, monkeypatch):
    monkeypatch.setattr(sub, "STRETCH", 300)
    monkeypatch.setattr(sub, "BUFFER", 1000)
    texts = corpus(6, 15)[:-1]
    assert rows(spark, texts) == dict(enumerate(brute(texts)))


def test_pivot_names_windows_that_can_be_shared():
    rng = random.Random(3)
    for _ in range(300):
        core = bytes(rng.choice(b"ab") for _ in range(sub.GRAM))
        side = lambda n: bytes(rng.choice(b"ab" if rng.random() < 0.3 else b"a") for _ in range(n))
        runs = []
        for _ in range(3):
            n = rng.randint(1, 60)
            rel = rng.randint(n - 1, sub.WINDOW - sub.GRAM)
            runs.append((side(rel) + core + side(n + sub.WINDOW - 1 - rel - sub.GRAM), rel, n))
        window = lambda r, l: r[0][r[1] - l : r[1] - l + sub.WINDOW]
        spans = [range(r[1] - r[2] + 1, r[1] + 1) for r in runs]
        left = []
        for r, span in zip(runs[1:], spans[1:]):
            (lo, hi), rest = sub.against_pivot(*r, *runs[0][:2])
            assert {l for l in span if lo <= l <= hi} == {l for l in span if l in spans[0] and window(r, l) == window(runs[0], l)}
            assert sorted([l for l in range(lo, hi + 1)] + [l for a, b, _ in rest for l in range(a, b + 1)]) == list(span)
            left.append({l: name for a, b, name in rest for l in range(a, b + 1)})
        for l in left[0].keys() & left[1].keys():
            if window(runs[1], l) == window(runs[2], l):
                assert left[0][l] == left[1][l]


def test_defined_cases(spark):
    long = corpus(3)[-1]
    df = spark.createDataFrame([(None, "k" * 250), (1, "m" * 150 + "n" * 150), (1, "o" * 50), (2, long), (3, "m" * 150 + "n" * 150), (3, "m" * 150 + "n" * 150)], "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept) for r in sub.remove_repeats(df, with_kept=True).collect()), key=str)
    assert [g[:4] for g in got] == [(1, 300, 300, 1), (1, 50, 0, 0), (2, 100_000, 100_000, 1), (3, 300, 300, 1), (3, 300, 300, 1), (None, 250, 250, 1)]
    assert got[1][4] == b"o" * 50
    assert sub.remove_repeats(df.limit(0)).count() == 0


def test_suffix_sort_orders_and_survives_collisions(monkeypatch):
    rng = random.Random(7)
    strings = ["".join(rng.choice("ab") for _ in range(rng.randint(1, 30))).encode() for _ in range(50)]
    lens = np.array([len(s) for s in strings])
    side = suffix_sort.Sides(suffix_sort.PrefixHashes(np.frombuffer(b"".join(strings), np.uint8)), np.cumsum(lens) - lens, lens)
    m = np.full((1, 64), -1, np.int64)
    m[0, :50] = np.arange(50)
    order = side.sort(m)
    assert order[0, :50].tolist() == sorted(range(50), key=lambda i: (strings[i], i))
    want = suffix_sort.plain_sort(strings, m[0])
    assert order[0].tolist() == want[0].tolist() and side.neighbours(order)[0].tolist() == want[1].tolist()
    texts = [b"xx" + b"a" * 6 + b"yy", b"zx" + b"a" * 6 + b"yq", b"xx" + b"a" * 6 + b"pp"]
    args = (texts, np.array([2, 2, 2]), [np.arange(3)], 8, np.zeros(3, int), np.full(3, 2))
    right = suffix_sort.shared_windows(*args)
    assert right.tolist() == [[False, True, True], [False, True, False], [False, False, True]]
    monkeypatch.setattr(suffix_sort, "BYTE_VALUES", np.ones(256, np.uint64))  # every string of one length collides
    assert suffix_sort.shared_windows(*args).tolist() == right.tolist()
