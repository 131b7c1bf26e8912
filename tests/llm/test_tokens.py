"""Token files and the BPE automaton against the tokenizers library and brute force."""

import random
import sys
import tracemalloc
import zlib

import numpy as np
from twigsieve import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from twigsieve.llm import bpe, token_files
from twigsieve.llm.queries import tokenizer_json

LIB = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
CODEC = bpe.Codec(tokenizer_json())
ODD = ["", " ", "  a", "a\x1c b", "a  \n\n b's", "x\xa0  y", "<|endoftext|>", "a<|endoftext|> b", "é 你好", "퟿\U0001f600  \t", "'S 's don't", "12 3 ab12", "aaaaaaaaaaaaaaaaaaaaa", "   ", "  z", "ﬀ İ ß"]


@pytest.mark.parametrize("text", ODD)
def test_codec_on_odd_texts(text):
    ids = LIB.encode(text, add_special_tokens=False).ids
    assert CODEC.encode(text) == ids
    assert CODEC.decode(ids) == LIB.decode(ids, skip_special_tokens=False)
    assert token_files.LibraryEncoder(tokenizer_json()).encode([text])[0].tolist() == ids


@settings(max_examples=300, deadline=None)
@given(st.text(max_size=60))
def test_codec_on_any_text(text):
    ids = LIB.encode(text, add_special_tokens=False).ids
    assert CODEC.encode(text) == ids
    assert CODEC.decode(ids) == LIB.decode(ids, skip_special_tokens=False)


def merged(word, merges):
    parts = list(word)
    for u, v, w in merges:
        out, i = [], 0
        while i < len(parts):
            if parts[i : i + 2] == [u, v]:
                out.append(w)
                i += 2
            else:
                out.append(parts[i])
                i += 1
        parts = out
    return parts


def test_gadgets_against_the_explicit_automaton_and_merging():
    rng = random.Random(5)
    for _ in range(150):
        labels, merges = {0: b"a", 1: b"b"}, []
        for _ in range(rng.randint(1, 6)):
            u, v = rng.choice(list(labels)), rng.choice(list(labels))
            if labels[u] + labels[v] not in labels.values():
                merges.append((u, v, len(labels)))
                labels[len(labels)] = labels[u] + labels[v]
        auto = bpe.Automaton(dict(labels), merges)
        arcs = bpe.explicit_automaton([0, 1], merges)
        for _ in range(40):
            word = [rng.randint(0, 1) for _ in range(rng.randint(1, 9))]
            want = merged(word, merges)
            assert auto.encode(bytes(97 + x for x in word)) == want
            state = 0
            for t in want:
                assert t in arcs[state]
                state = arcs[state][t]


@pytest.mark.parametrize("ids", [[5], [0] * 9000, list(range(5000)), [2**32 - 1, 0], [7, 7, 7, 2**31]])
def test_blocks_round_trip(ids):
    a = np.array(ids, np.uint32)
    s = token_files.Shard(token_files.encode_shard([1, None], [a, a[:1]]))
    assert s.ids().tolist() == [*ids, ids[0]] and s.doc_ids == [1, None] and s.lengths.tolist() == [len(ids), 1]
    both = np.append(a, a[:1])
    assert s.block(len(s.starts) - 1).tolist() == both[(len(s.starts) - 1) * token_files.BLOCK :].tolist()


@pytest.mark.parametrize("width", range(33))
def test_bits_lie_one_after_another(width):
    rng = random.Random(width)
    for n in (0, 1, 7, 8, 9, 333):
        v = [rng.getrandbits(width) if width else 0 for _ in range(n)]
        raw = token_files.pack_bits(np.array(v, np.uint32), width)
        assert int.from_bytes(raw, "little") == sum(x << (i * width) for i, x in enumerate(v))
        assert len(raw) == token_files.packed_size(n, width)
        assert token_files.unpack_bits(raw + b"\xff", n, width).tolist() == v


def test_packing_takes_no_byte_for_each_bit():
    v = np.arange(200_000, dtype=np.uint32) % (1 << 15)
    tracemalloc.start()
    raw = token_files.pack_bits(v, 15)
    assert token_files.unpack_bits(raw, len(v), 15)[-9:].tolist() == v[-9:].tolist()
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 30 * len(v)


def test_patches_keep_blocks_narrow():
    a = np.arange(4096, dtype=np.uint32) % 256
    a[::100] = 50_000
    assert len(token_files.encode_block(a)) < 4096 + 41 * 6 + 32


def test_token_file_rows(spark, tmp_path):
    texts = {3: "the cat", 1: None, 2: "", 9: "x" * 50_000, 7: "a<|endoftext|>b"}
    df = spark.createDataFrame([(k, t, "clash") for k, t in texts.items()], "doc_id long, text string, part string").repartition(3)
    token_files.write_token_files(df, str(tmp_path / "f"), tokenizer_json(), shard_tokens=4)
    got = {r.doc_id: r for r in token_files.read_token_files(spark, str(tmp_path / "f")).collect()}
    at = 0
    for k in sorted(texts):
        ids = [*LIB.encode(texts[k] or "", add_special_tokens=False).ids, 0]
        assert (got[k].start, got[k].n_tokens, got[k].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    empty = str(tmp_path / "e")
    token_files.write_token_files(df.limit(0), empty, tokenizer_json())
    assert token_files.read_token_files(spark, empty).count() == 0


def test_short_stretches_are_remembered_whole_and_the_memo_stays_bounded():
    enc = token_files.LibraryEncoder(tokenizer_json(), most=200)
    rng = random.Random(4)
    tails = ["", ",", ".\"", "!!", "'s", "-x9", "3", "$$$é", "\n", "\n\nfoo,"]
    for k in range(30):
        words = ["".join(rng.choice("abcdeéß") for _ in range(rng.randint(1, 3))) + rng.choice(tails) for _ in range(60)]
        texts = [" ".join(words), " " + words[0], "\n".join(words[:9]), "".join(words[:3]), "", "  ".join(words[:4])]
        got = enc.encode(texts, np.array([0], "<u4").tobytes())
        assert [x.tolist() for x in got] == [[*LIB.encode(t, add_special_tokens=False).ids, 0] for t in texts]
    enc.encode(["so, said."])
    assert " said." in enc.memo
    asked = []
    enc.learn = lambda words, rest: asked.extend([*words, *rest])
    assert enc.encode(["so, said."])[0].tolist() == LIB.encode("so, said.").ids and not asked
    assert len(enc.memo) + len(enc.old) <= 2 * (100 + 600)


def test_known_words_take_no_python_step_each():
    enc = token_files.LibraryEncoder(tokenizer_json())
    rng = random.Random(7)
    words = list({"".join(rng.choice("abcdeéß") for _ in range(7)): 0 for _ in range(3000)})
    enc.encode([" ".join(words)])
    steps, before = 0, sys.gettrace()

    def count(frame, event, arg):
        nonlocal steps
        steps += event == "line"
        return count

    for text in (" ".join(words), " ".join(w + ".\"" for w in words)):
        sys.settrace(count)
        try:
            got = enc.encode([text])
        finally:
            sys.settrace(before)
        assert got[0].tolist() == LIB.encode(text, add_special_tokens=False).ids
    assert steps < len(words)


def test_batches_of_any_texts_with_little_memo():
    enc = token_files.LibraryEncoder(tokenizer_json(), most=40)
    rng = random.Random(11)
    bits = [" ", " ", " ", "\n", "a", "be", "é", "ßa", "'s", "'", ",", "1", "你", "\t", "\xa0", "\x85", "\x1c", "\r\n", "  ", "\n\n", "<|endoftext|>", "x" * 150]
    for k in range(200):
        own = bits[:13] if k % 2 else bits
        texts = ["".join(rng.choice(own) for _ in range(rng.randint(0, 14))) for _ in range(12)]
        got = enc.encode(texts, np.array([7], "<u4").tobytes())
        assert [x.tolist() for x in got] == [[*LIB.encode(t, add_special_tokens=False).ids, 7] for t in texts]
    assert enc.encode([]) == [] and max(map(len, enc.memo.keys.to_pylist())) <= token_files.REMEMBERED_BYTES


def test_few_parts_leave_a_large_memo_alone():
    enc = token_files.LibraryEncoder(tokenizer_json())
    rng = random.Random(8)
    words = list({"".join(rng.choice("abcdeéß") for _ in range(7)): 0 for _ in range(22_000)})
    enc.encode([" ".join(words)])
    assert len(enc.memo) > token_files.KEPT_MEMO
    before = enc.memo
    text = f"{words[1]}, {words[0]}\n{words[2]}-x9  9"
    assert enc.encode([text, ""], b"\7\0\0\0")[0].tolist() == [*LIB.encode(text, add_special_tokens=False).ids, 7]
    assert enc.memo is before
    assert enc.encode([" ".join(words[:9000])])[0].tolist() == LIB.encode(" ".join(words[:9000]), add_special_tokens=False).ids
    assert enc.memo is not before


@pytest.mark.parametrize("sizes", [[], [0, 0], [5] * 27, [5] * 31, [1, 999, 1, 0, 0], [100, 0], [60, 60, 60, 3]])
def test_batches_have_no_small_rest(sizes):
    got = list(token_files.even_batches(["x" * n for n in sizes], 100))
    assert [i for lo, hi in got for i in range(lo, hi)] == list(range(len(sizes)))
    assert len(got) <= max(1, round(sum(sizes) / 100))


def test_bpe_rows(spark):
    df = spark.createDataFrame([(1, None, 1), (2, "hello  world <|endoftext|>", 2), (None, "", 3), (2, "hello", 4)], "doc_id long, text string, ids int")
    rows = bpe.encode_documents(df, tokenizer_json(), with_ids=True).collect()
    assert len(rows) == 4
    for r in rows:
        assert r.n_tokens == len(r.ids) and LIB.decode(r.ids, skip_special_tokens=False) == r.decoded
    assert bpe.encode_documents(df.limit(0), tokenizer_json()).count() == 0


def test_very_long_words_are_read_once():
    codec = bpe.Codec(tokenizer_json())
    rng = random.Random(2)
    for word in ("a" * 30_000, "".join(rng.choice("abcdeé") for _ in range(20_000)), " " + "ab" * 9_000):
        assert codec.encode(word) == LIB.encode(word, add_special_tokens=False).ids


def test_table_equals_the_explicit_automaton_for_first_merges_of_the_vocabulary():
    import json

    j = json.loads(tokenizer_json())
    vocab, pairs = j["model"]["vocab"], [m.split(" ") if isinstance(m, str) else m for m in j["model"]["merges"]][:40]
    used = sorted({c for a, b in pairs for c in a + b})
    ids = {c: vocab[c] for c in used}
    stand_in = bpe.byte_alphabet()
    labels = {i: bytes([stand_in[c]]) for c, i in ids.items()}
    merges = []
    for a, b in pairs:
        u, v, w = vocab[a], vocab[b], vocab[a + b]
        labels[w] = labels[u] + labels[v]
        merges.append((u, v, w))
    auto, arcs = bpe.Automaton(dict(labels), merges), bpe.explicit_automaton(sorted(ids.values()), merges)
    reached, todo = {0: None}, [0]  # states by the last token read
    while todo:
        s = todo.pop()
        for token, t in arcs[s].items():
            if t not in reached:
                reached[t] = token
                todo.append(t)
    for s, last in reached.items():
        if last is not None:
            assert {b for b in labels if auto.tokens.get(labels[b]) == b and auto.arc(last, b)} == set(arcs[s])


def test_repeated_ids_go_in_order_of_their_texts(spark, tmp_path):
    rows = [(5, "b b"), (5, "a"), (5, "a"), (None, "z"), (4, "x y z")]
    token_files.write_token_files(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), str(tmp_path / "r"), tokenizer_json())
    got = sorted((r.start, r.doc_id, r.n_tokens) for r in token_files.read_token_files(spark, str(tmp_path / "r")).collect())
    want, at = [], 0
    for k, t in [(None, "z"), (4, "x y z"), (5, "a"), (5, "a"), (5, "b b")]:
        n = len(LIB.encode(t, add_special_tokens=False).ids) + 1
        want.append((at, k, n))
        at += n
    assert got == want
