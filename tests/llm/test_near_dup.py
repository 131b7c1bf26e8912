"""Near duplicates against brute force."""

import random
import re

import numpy as np

from twigsieve.llm import near_dup as nd


def sets_of(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return set()
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)}


def brute(rows):
    sets = [sets_of(t) for _, t in rows]
    up = list(range(len(rows)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 75 * len(sets[i] | sets[j]):
                up[root(i)] = root(j)
    low = {}
    for i, (k, _) in enumerate(rows):
        low[root(i)] = min(low.get(root(i), k), k)
    return sorted((k, len(s), low[root(i)], k == low[root(i)]) for i, ((k, _), s) in enumerate(zip(rows, sets)))


def corpus(seed=1, n=160):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(400)]
    bases = [[rng.choice(vocab) for _ in range(rng.choice([30, 80, 200]))] for _ in range(12)]
    rows = []
    for i in range(n):
        w = list(rng.choice(bases))
        for _ in range(rng.choice([0, 1, 1, 2, 3, 5])):
            w[rng.randrange(len(w))] = rng.choice(vocab)
        rows.append((i, " ".join(w)))
    return rows


def test_against_brute_force(spark):
    rows = corpus() + [(900, ""), (901, None), (902, "One two"), (903, "one  TWO"), (904, "é É"), (905, "É é"), (906, "x\xa0y a b c"), (907, "long " * 50_000), (-3, corpus()[0][1])]
    df = spark.createDataFrame([(k, t, "z") for k, t in rows], "doc_id long, text string, fp string").repartition(3)
    got = sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in nd.near_duplicates(df).collect())
    assert got == brute(rows)


def test_blocks_and_repeats(spark, monkeypatch):
    monkeypatch.setattr(nd, "BLOCK", 4)
    monkeypatch.setattr(nd, "BUCKET_BLOCK", 8)
    rows = corpus(4, 120)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in nd.near_duplicates(df).collect())
    assert got == brute(rows)


def test_defined_cases(spark):
    df = spark.createDataFrame([(None, "a b c d e f"), (4, "a b c d e f"), (4, "other words are here now"), (4, "a b c d e f"), (None, "alone it stands here today")], "doc_id long, text string")
    got = sorted(((r.doc_id, r.component_id, r.kept) for r in nd.near_duplicates(df).collect()), key=str)
    assert got == sorted([(None, 4, False), (4, 4, True), (4, 4, True), (4, 4, True), (None, None, True)], key=str)
    assert nd.near_duplicates(df.limit(0)).count() == 0


def test_odd_sketch_estimates():
    rng = np.random.default_rng(0)
    for j in (0.7, 0.8, 0.95):
        got = []
        for _ in range(30):
            shared, own = int(1000 * j), int(1000 * (1 - j)) // 2
            x = rng.integers(0, 1 << 63, shared + 2 * own, dtype=np.uint64)
            s = nd.odd_sketches(np.stack([nd.min_samples(x[: shared + own]), nd.min_samples(np.concatenate([x[:shared], x[shared + own :]]))]))
            z = int(np.bitwise_count((s[0] ^ s[1]).view(np.uint64)).sum())
            got.append(1 + nd.SKETCH_BITS / (4 * nd.SAMPLES) * np.log(1 - 2 * z / nd.SKETCH_BITS))
        assert abs(np.mean(got) - j) < 0.03


def test_sketches_lose_no_more_than_bands():
    """The chance that a pair's sketches differ too much, from the exact distribution of parities."""
    bits, at = nd.SKETCH_BITS, np.arange(nd.SKETCH_BITS + 1)
    for j in (0.75, 0.76, 0.8):
        ones, lost, chance = np.eye(bits + 1)[0], 0.0, j**nd.SAMPLES
        for differing in range(nd.SAMPLES + 1):
            lost += chance * ones[nd.most_differing(nd.LOW) + 1 :].sum()
            chance *= (nd.SAMPLES - differing) / (differing + 1) * (1 - j) / j
            for _ in range(2):  # a sample that differs flips one bit of each sketch
                up, down = ones * (bits - at) / bits, ones * at / bits
                ones = np.append(0, up[:-1]) + np.append(down[1:], 0)
        assert lost <= (1 - j**nd.ROWS) ** nd.BANDS
