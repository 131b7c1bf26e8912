"""BPE encoding by a deterministic tokenization automaton, and decoding by its arc labels.

The automaton reads *tokens*: a token sequence is accepted exactly if it is what the merges make of its bytes. It is
built one merge gadget at a time. At first one state has an arc to itself for every byte. The gadget of merge
(u, v) -> w takes each target t of u-arcs that still has a v-arc, puts a copy of t without its v-arc in its place,
and adds a w-arc to every state that has such a u-arc, leading where t's v-arc led before.

All arcs with one label lead to one state, so a state is named by the last token read, and differs from the state it
was copied from only by removed arcs. ``Automaton`` keeps just that difference (a token's parent state, the number of
gadgets applied when it was copied, the removed arcs by the merge that removed them), and arcs of merged labels are
found through their left half at the time they were added. The whole table (states x tokens) would have 2.5 billion
arcs for 50,000 tokens, so rows are filled as they are met and stay. ``explicit_automaton`` builds every arc; tests
hold the table against it arc by arc, for merge lists and for the first merges of a real vocabulary.

Encoding reads a pre-split word once, left to right. As every string has one accepted path, each prefix of the word
has one state, its path's last token: the one token that ends there and has an arc from the state where it begins. So
a byte costs a look-up for each token that ends at it, and nothing is taken back. Decoding concatenates arc labels.

Defined cases: null text is empty (no ids, hash of the empty string); strings of added tokens in a text become their
ids, as in the library; columns other than doc_id and text are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.llm.chunks import PIECE, WHITE, byte_alphabet, sub_batches
from twigsieve.runtime import ship_package, tidied, worker_state

MEMO_PIECES = 300_000
MEMO_ARCS = 200_000
PRE_SPLIT = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{WHITE}\p{{L}}\p{{N}}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")


class Automaton:
    """States are last tokens; -1 is the start state."""

    def __init__(self, labels: dict[int, bytes], merges: list[tuple[int, int, int]]):
        """labels: token -> bytes; merges: (left, right, result) by rank."""
        self.labels = labels
        self.left: dict[int, int] = {}
        self.right: dict[int, int] = {}
        self.made: dict[int, int] = {}
        self.removed: dict[tuple[int, int], int] = {}
        self.tokens: dict[bytes, int] = {labels[t]: t for t in labels if len(labels[t]) == 1}
        for k, (u, v, w) in enumerate(merges):
            self._gadget(k, u, v, w)
        self.ends: dict[bytes, int] = dict(self.tokens)  # every ending of a token; -1 if it is no token itself
        for raw in self.tokens:
            for i in range(1, len(raw)):
                self.ends.setdefault(raw[i:], -1)
        self.table: dict[int, bool] = {}
        self.width = max(labels, default=0) + 1

    def _gadget(self, k: int, u: int, v: int, w: int) -> None:
        # can u be followed by v before this gadget? if not, no state has a w-arc
        live = self.tokens.get(self.labels[u]) == u and self.tokens.get(self.labels[v]) == v and self._arc(u, v, k)
        self.removed.setdefault((u, v), k)
        if w in self.made:
            raise ValueError("a token is made by two merges")
        self.left[w], self.right[w], self.made[w] = u, v, k
        if live:
            self.tokens[self.labels[w]] = w

    def _arc(self, a: int, b: int, k: int) -> bool:
        """Has state a an arc b once the first k gadgets are applied?"""
        removed, made = self.removed, self.made
        while True:
            if removed.get((a, b), k) < k:
                return False
            ra, rb = made.get(a, -1), made.get(b, -1)
            if ra < 0 and rb < 0:
                return True
            if ra > rb:  # a was copied from the state of its right half, with b already there or not
                k, a = ra, self.right[a]
            else:  # b was added to the states that had an arc for its left half
                k, b = rb + 1, self.left[b]

    def arc(self, a: int, b: int) -> bool:
        key = a * self.width + b
        got = self.table.get(key)
        if got is None:
            if len(self.table) >= MEMO_ARCS:
                self.table.clear()
            got = self.table[key] = a < 0 or self._arc(a, b, len(self.made) + 1)
        return got

    def encode(self, word: bytes) -> list[int]:
        """The one accepted path that spells word: the state of every prefix, then the path back from the last."""
        whole = self.tokens.get(word)
        if whole is not None:
            return [whole]
        n, ends, known, width = len(word), self.ends.get, self.table.get, self.width
        state, begin = [-1] * (n + 1), [0] * (n + 1)
        try:
            for i in range(1, n + 1):
                j = i - 1
                while True:
                    t = ends(word[j:i])
                    if t >= 0:
                        got = known(state[j] * width + t)
                        if got or got is None and self.arc(state[j], t):
                            break
                    j -= 1
                state[i], begin[i] = t, j
        except TypeError:
            raise ValueError("no path: a byte has no token") from None
        out, i = [], n
        while i:
            out.append(state[i])
            i = begin[i]
        out.reverse()
        return out

    def decode(self, ids: list[int]) -> bytes:
        return b"".join([self.labels[i] for i in ids])


def explicit_automaton(alphabet: list[int], merges: list[tuple[int, int, int]]) -> dict[int, dict[int, int]]:
    """Every state's arcs, gadget by gadget; state 0 starts. For small merge lists and tests."""
    arcs: dict[int, dict[int, int]] = {0: {a: 0 for a in alphabet}}
    for u, v, w in merges:
        old = {s: dict(x) for s, x in arcs.items()}
        copies: dict[int, int] = {}
        for s in list(arcs):
            t = old[s].get(u)
            if t is None or v not in old[t]:
                continue
            if t not in copies:
                copies[t] = len(arcs)
                arcs[copies[t]] = dict(old[t])
            arcs[s][u] = copies[t]
        for t, c in copies.items():
            if u in arcs[c] and arcs[c][u] in copies:
                arcs[c][u] = copies[arcs[c][u]]
            del arcs[c][v]
        for s in list(arcs):
            if u in arcs[s]:
                t = next((t for t, c in copies.items() if c == arcs[s][u]), None)
                if t is not None:
                    arcs[s][w] = old[t][v]
    return arcs


class Codec:
    """A tokenizer file's vocabulary and merges behind the automaton, with pre-splitting and added tokens."""

    def __init__(self, tokenizer_json: str):
        j = json.loads(tokenizer_json)
        vocab = j["model"]["vocab"]
        stand_in = byte_alphabet()
        self.added = {t["content"]: t["id"] for t in j.get("added_tokens") or []}
        labels = {i: bytes(stand_in[c] for c in s) for s, i in vocab.items() if s not in self.added}
        pairs = [m.split(" ") if isinstance(m, str) else m for m in j["model"]["merges"]]
        self.auto = Automaton(labels, [(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs])
        self.auto.labels.update({i: s.encode() for s, i in self.added.items()})
        self.cut = regex.compile("|".join(regex.escape(s) for s in sorted(self.added, key=len, reverse=True))) if self.added else None

    def piece_ids(self, piece: str) -> list[int]:
        out: list[int] = []
        for word in PRE_SPLIT.findall(piece):
            out += self.auto.encode(word.encode())
        return out

    def stretches(self, text: str) -> Iterator[tuple[str, int | None]]:
        """Plain stretches and added tokens of a text in order."""
        if self.cut is None or not self.cut.search(text):
            yield text, None
            return
        at = 0
        for m in self.cut.finditer(text):
            if m.start() > at:
                yield text[at : m.start()], None
            yield m[0], self.added[m[0]]
            at = m.end()
        if at < len(text):
            yield text[at:], None

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        for s, special in self.stretches(text):
            out += [special] if special is not None else [i for c in PIECE.findall(s) for i in self.piece_ids(c)]
        return out

    def decode(self, ids: list[int]) -> str:
        return self.auto.decode(ids).decode("utf-8", "replace")


class Remembered(dict):
    """piece -> (number of ids, decimal ids, label bytes of those ids). Two generations of MEMO_PIECES / 2: what is asked
    for again moves to the young one, the rest goes with the old one."""

    def __init__(self, codec: Codec):
        self.codec, self.old = codec, {}

    def __missing__(self, piece: str):
        got = self.old.get(piece)
        if got is None:
            ids = self.codec.piece_ids(piece)
            got = (len(ids), ",".join(map(str, ids)), self.codec.auto.decode(ids))
        if len(self) >= MEMO_PIECES // 2:
            self.old = dict(self)
            self.clear()
        self[piece] = got
        return got


def encode_documents(docs: DataFrame, tokenizer_json: str, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for every whole text; with_ids adds ids array<int> and decoded."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(tokenizer_json)  # the vocabulary file: a fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = worker_state(("automaton", hash(held.value)), lambda: Remembered(Codec(held.value)))  # compiled once for each worker
        codec = memo.codec
        for b in batches:
            keys, texts = b.column("doc_id").to_pylist(), b.column("text").to_pylist()
            for lo, hi in sub_batches(texts):
                n, ids_hex, text_hex, all_ids, decoded = [], [], [], [], []
                for t in texts[lo:hi]:
                    got = []
                    for s, special in codec.stretches(t):
                        if special is None:
                            got += map(memo.__getitem__, PIECE.findall(s))
                        else:
                            got.append((1, str(special), codec.auto.labels[special]))
                    decimal = ",".join([g[1] for g in got])
                    text = b"".join([g[2] for g in got]).decode("utf-8", "replace")
                    n.append(sum([g[0] for g in got]))
                    ids_hex.append(hashlib.sha256(decimal.encode()).hexdigest())
                    text_hex.append(hashlib.sha256(text.encode()).hexdigest())
                    if with_ids:
                        all_ids.append([int(x) for x in decimal.split(",")] if decimal else [])
                        decoded.append(text)
                cols = {"doc_id": pa.array(keys[lo:hi], pa.int64()), "n_tokens": pa.array(n, pa.int64()), "ids_sha256": pa.array(ids_hex), "decoded_sha256": pa.array(text_hex)}
                if with_ids:
                    cols |= {"ids": pa.array(all_ids, pa.list_(pa.int32())), "decoded": pa.array(decoded, pa.string())}
                yield pa.RecordBatch.from_pydict(cols)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>, decoded string" * with_ids
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(tidied(run, keeps=True), schema)
