"""Encodings, profiles, envelopes and the index: worked examples and properties."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from twigsieve.operators import encode, index, profiles as pf, verify
from twigsieve.operators.envelope import Envelope


def tree(text):
    """label(child,child) -> labels, depths"""
    labels, depths, d, word = [], [], 0, ""
    for c in text.replace(" ", ""):
        if c in "(),":
            if word:
                labels.append(word)
                depths.append(d)
                word = ""
            d += {"(": 1, ")": -1, ",": 0}[c]
        else:
            word += c
    if word:
        labels.append(word)
        depths.append(d)
    return labels, depths


EXAMPLES = {
    "F(C(B(A)),A(B(A,A,A)))": "ABCFABABABAF", "D(A(A,A,A,A))": "AAAAAAAAD", "D(C(B(A,C,B,A)))": "ABCBBBABCD", "C(D(C,D(C,C)))": "CDCDCDDC",
    "E(E(D(E(B(C),A),D(C))))": "CBEAEDCDDEE", "E(D(D,E(E),E,D))": "DDEEDEDDDE", "C(C(D(D(D),D),C,C(C)))": "DDDDDCCCCCCC",
    "F(F,F(E(F,E(E(E)))))": "FFFEEEEEFF", "F(E,F(E(F,E(E(E)))))": "EFFEEEEEFF", "a": "a",
}


@pytest.mark.parametrize("text", EXAMPLES)
def test_sequences_of_the_book_example(text):
    labels, depths = tree(text)
    assert "".join(encode.sequence_of(labels, depths)) == EXAMPLES[text]


def random_tree(rng, n=9, labels="abcd"):
    parent = [-1] + [rng.randrange(i) for i in range(1, n)]
    kids = [[] for _ in range(n)]
    for i, p in enumerate(parent[1:], 1):
        kids[p].append(i)
    out_l, out_d = [], []

    def go(i, d):
        out_l.append(rng.choice(labels))
        out_d.append(d)
        for k in kids[i]:
            go(k, d + 1)

    go(0, 0)
    return out_l, out_d


@settings(max_examples=200, deadline=None)
@given(st.integers(0, 10**6))
def test_length_and_decoding(seed):
    labels, depths = random_tree(random.Random(seed), 1 + seed % 12)
    seq = encode.sequence_of(labels, depths)
    nums = encode.sequence_of(list(range(len(labels))), depths)
    leaves = sum(1 for i in range(len(depths)) if i + 1 == len(depths) or depths[i + 1] <= depths[i])
    assert len(seq) == len(labels) - 1 + leaves
    up = encode.parents_of(np.array(depths)).tolist()
    assert encode.decode(nums, seq) == [(i, None if u < 0 else u, x) for i, (u, x) in enumerate(zip(up, labels))]


def test_native_encoding_equals_the_single_tree_one(spark):
    rng = random.Random(4)
    rows = [(i, 0, *random_tree(rng, 1 + i % 15), None) for i in range(60)]
    rows = [(i, f, x, d, [{} for _ in x]) for i, f, x, d, _ in rows]
    df = spark.createDataFrame(rows, "doc_id long, family int, labels array<string>, depths array<int>, attrs array<map<string,string>>")
    got = {r.doc_id: list(r.seq) for r in encode.lps(df).collect()}
    assert all(got[i] == encode.sequence_of(x, d) for i, _, x, d, _ in rows)
    nums = {r.doc_id: list(r.seq) for r in encode.nps(df).collect()}
    assert all(nums[i] == encode.sequence_of(list(range(len(x))), d) for i, _, x, d, _ in rows)
    classic = {r.doc_id: list(r.seq) for r in encode.prufer_classic(df).collect()}
    assert all(len(classic[i]) == max(0, len(x) - 2) for i, _, x, _, _ in rows)


@pytest.mark.parametrize(
    "text, chains",
    [
        ("//a/b//c", [[("//", "a"), ("/", "b"), ("//", "c")]]),
        ("/a", [[("/", "a")]]),
        ('//x[y[@z="S"]]/w[@k="V"]', [[("//", "x"), ("/", "y")], [("//", "x"), ("/", "w")]]),
        ("//a[.//b]" .replace(".//", "//"), [[("//", "a"), ("//", "b")]]),
        ("//a[b and c]/d", [[("//", "a"), ("/", "b")], [("//", "a"), ("/", "c")], [("//", "a"), ("/", "d")]]),
        ("a/*", [[("//", "a"), ("/", "*")]]),
    ],
)
def test_parser(text, chains):
    assert pf.chains(pf.parse(text)) == chains


@pytest.mark.parametrize("text", ["", "//", "/a[", "a]", "a/", "//a[@]", "a b", "a[b='x]"])
def test_parser_rejects(text):
    with pytest.raises(pf.ProfileError):
        pf.parse(text)


DISMISSED = [("//x[c]/b", "x(b,c)"), ("//a[b]/b", "a(b)"), ("//x[//b]//c", "x(y(b,c))")]


@pytest.mark.parametrize("xpath, doc", DISMISSED)
def test_whole_twig_sequences_dismiss_xpath_matches_and_chains_dont(xpath, doc):
    labels, depths = tree(doc)
    t, seq = pf.parse(xpath), encode.sequence_of(labels, depths)
    assert verify.matches(t, verify.Tree(labels, depths, None))
    inside = lambda s: (lambda it: all(x in it for x in s))(iter(seq))
    assert not inside(pf.twig_sequence(t)) and all(inside(s) for s in pf.sequences(t))


def random_profile(rng):
    text = rng.choice(["/", "//"]) + rng.choice("abcd")
    for _ in range(rng.randint(0, 3)):
        if rng.random() < 0.3:
            text += f"[{rng.choice(['', '//'])}{rng.choice('abcd')}]"
        text += rng.choice(["/", "//"]) + rng.choice("abcd*")
    return text


def slow_match(s, labels, depths, up, i):
    if s.label not in ("*", labels[i]):
        return False
    below = [j for j in range(i + 1, len(labels)) if all(depths[k] > depths[i] for k in range(i + 1, j + 1))]
    return all(any((c.axis == "//" or up[j] == i) and slow_match(c, labels, depths, up, j) for j in below) for c in s.children)


def test_matches_imply_subsequences_and_equal_slow_evaluation():
    rng = random.Random(9)
    hits = 0
    for _ in range(3000):
        labels, depths = random_tree(rng, rng.randint(1, 10))
        t = pf.parse(random_profile(rng))
        doc = verify.Tree(labels, depths, None)
        got = verify.matches(t, doc)
        up = doc.parent.tolist()
        assert got == any(slow_match(t, labels, depths, up, i) for i in range(len(labels)) if t.axis == "//" or i == 0)
        seq = encode.sequence_of(labels, depths)
        inside = lambda s: (lambda it: all(x in it for x in s))(iter(seq))
        if got:
            hits += 1
            assert all(inside(s) for s in pf.sequences(t))
        if pf.plain(t) and all(c[1:] == [x for x in c[1:] if x[0] == "/"] for c in pf.chains(t)) and verify.matches_ordered(t, doc) and "*" not in str(t):
            assert inside(pf.twig_sequence(t))
    assert hits > 300


def test_envelope_of_three_and_the_printed_miss():
    sym = {c: i for i, c in enumerate("ABCDEF")}
    lo, hi = "ABEDFEECCEE", "ACFEFEFFFFF"
    box = Envelope([sym[c] for c in lo], [sym[c] for c in hi], len(lo), len(lo))
    doc = [sym[c] for c in "ABCFABABABAF"]
    assert not box.hits(doc)
    members = [[sym[c] for c in s] for s in ("AAB", "ABCD", "CA")]
    e = Envelope.merge([Envelope.of(m) for m in members])
    assert (e.lo, e.hi, e.min_len, e.max_len) == ([0, 0, 1, 3], [2, 1, 2, 3], 2, 4)
    assert all(e.contains(Envelope.of(m)) for m in members)


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10**6))
def test_envelopes_never_dismiss(seed):
    rng = random.Random(seed)
    seq = lambda n: [rng.randint(1, 6) for _ in range(n)]
    group = [seq(rng.randint(1, 5)) for _ in range(4)]
    docs = [seq(rng.randint(1, 12)) for _ in range(4)]
    inside = lambda s, d: (lambda it: all(x in it for x in s))(iter(d))
    e, de = (Envelope.merge([Envelope.of(x) for x in g]) for g in (group, docs))
    for d in docs:
        if any(inside(s, d) for s in group):
            assert e.hits(d) and e.meets(de)


@pytest.mark.parametrize("split", ["overlap", "linear", "random"])
@pytest.mark.parametrize("enlarge", ["margin", "area"])
def test_dynamic_index_equals_a_scan(split, enlarge):
    rng = random.Random(3)
    t = index.EnvelopeTree(6, 2, split, enlarge)
    held = {}
    for k in range(300):
        if held and rng.random() < 0.35:
            ref = rng.choice(sorted(held))
            if rng.random() < 0.5:
                assert t.delete(held.pop(ref), ref)
            else:
                new = [rng.randint(1, 9) for _ in range(rng.randint(1, 6))]
                assert t.update(held[ref], new, ref)
                held[ref] = new
        else:
            held[k] = [rng.randint(1, 9) for _ in range(rng.randint(1, 6))]
            t.insert(held[k], k)
    assert t.count == len(held) and not t.delete([99], -1)
    levels = t.levels()
    assert all(n.level == 0 for n in levels[-1])
    for nodes in levels:
        for n in nodes:
            assert len(n.entries) <= 6 and (n is t.root or len(n.entries) >= 2)
            assert all(n.box.contains(index.box_of(e)) for e in n.entries)
    flat = index.FlatIndex(t)
    inside = lambda s, d: (lambda it: all(x in it for x in s))(iter(d))
    for _ in range(60):
        d = [rng.randint(1, 9) for _ in range(rng.randint(1, 25))]
        want = sorted(k for k, s in held.items() if inside(s, d))
        assert sorted(t.search(d)[0]) == want
        hits, _ = flat.search(np.array(d), np.array(d))
        assert sorted(flat.refs[i] for i in hits) == want


def test_bulk_tables_hold_everything_once(spark):
    rng = random.Random(8)
    rows = [(k, [rng.randint(1, 9) for _ in range(rng.randint(1, 6))]) for k in range(500)]
    nodes, entries, height = index.bulk_tables(spark.createDataFrame(rows, "entry_id long, seq array<int>"), 8)
    n = {(r.level, r.node_id): r for r in nodes.collect()}
    assert height == 3 and len([k for k in n if k[0] == height - 1]) == 1
    for e in entries.collect():
        at, level = e.node_id, 0
        while at is not None:
            box = n[level, at]
            assert all(l <= s <= h for l, s, h in zip(box.lo, e.seq, box.hi)) and box.min_len <= len(e.seq) <= box.max_len
            at, level = box.parent_id, level + 1
