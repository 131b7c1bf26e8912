"""Language identification: averaged hashed subword embeddings under a linear softmax, trained by SGD in numpy.

A word's subwords are its bytes' 2-, 3- and 4-grams between word marks, and the whole word, hashed into BUCKETS rows
of an embedding table. A text's vector is the mean over all subwords of all its words; a linear layer and a softmax
with a fitted temperature give calibrated probabilities. Since both layers are linear, prediction adds, per word, the
product of embedding and layer, remembered by word.

Training takes at most TRAIN_ROWS whole texts of each language (a hash of the id decides): a bounded sample. A step
takes stretches of up to WINDOW words at random places of its texts. A fifth of the sample fits the temperature and
the rejection threshold.

Defined cases: null text or text without a letter is ``und`` with score 0; rows with null lang don't train; nothing
to learn from gives ``und`` for all; columns other than doc_id, text and lang are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.llm.chunks import sub_batches
from twigsieve.llm.sampling import bounded_sample, held_out
from twigsieve.runtime import ship_package, tidied

BUCKETS = 1 << 15
DIM = 16
GRAMS = (2, 3, 4)
TRAIN_ROWS = 400
EPOCHS = 12
WINDOW = 64
REJECT_SHARE = 0.001
REJECT_MOST = 0.5
MEMO_WORDS = 100_000
UNKNOWN = "und"
LETTER = regex.compile(r"\p{L}")
MIX = np.uint64(0x9E3779B97F4A7C15)


def subwords(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(owner word, bucket) of every subword of a list of words."""
    raw = [b"<" + w.encode() + b">" for w in words]
    lens = np.array([len(r) for r in raw], np.int64)
    buf = np.frombuffer(b"".join(raw), np.uint8).astype(np.uint64)
    owner = np.repeat(np.arange(len(raw)), lens)
    starts = np.cumsum(lens) - lens
    left = np.repeat(starts + lens, lens) - np.arange(len(buf))  # bytes to the word's end
    owners, buckets = [], []
    for n in GRAMS:
        if len(buf) < n:
            continue
        h = np.full(len(buf) - n + 1, n, np.uint64)
        for j in range(n):
            h = h * np.uint64(0x100000001B3) ^ buf[j : len(buf) - n + 1 + j]
        fits = left[: len(h)] >= n
        owners.append(owner[: len(h)][fits])
        buckets.append(((h[fits] * MIX) >> np.uint64(64 - 15)).astype(np.int64))
    whole = np.zeros(len(raw), np.uint64)
    power = np.uint64(0x100000001B3)
    weights = np.ones(int(lens.max(initial=0)) + 1, np.uint64)
    np.multiply.accumulate(np.full(len(weights) - 1, power), out=weights[1:])
    if len(buf):
        whole = np.add.reduceat(buf * weights[left], starts)
    owners.append(np.arange(len(raw)))
    buckets.append(((whole * MIX) >> np.uint64(64 - 15)).astype(np.int64))
    return np.concatenate(owners), np.concatenate(buckets)


def subwords_of(words: list[str], together: int = 10_000) -> tuple[np.ndarray, np.ndarray]:
    """(buckets, word by word; how many each word has), a part of the words at a time."""
    buckets, sizes = [np.zeros(0, np.uint16)], [np.zeros(0, np.int64)]
    for at in range(0, len(words), together):
        part = words[at : at + together]
        owner, bucket = subwords(part)
        buckets.append(bucket[np.argsort(owner, kind="stable")].astype(np.uint16))  # BUCKETS is 2^15
        sizes.append(np.bincount(owner, minlength=len(part)))
    return np.concatenate(buckets), np.concatenate(sizes)


def words_of(text: str) -> list[str]:
    return text.lower().split()


@dataclass
class Model:
    labels: list[str]
    table: np.ndarray  # BUCKETS x labels: embedding times layer
    bias: np.ndarray
    temperature: float = 1.0
    reject_below: float = 0.0

    def probabilities(self, sums: np.ndarray, counts: np.ndarray) -> np.ndarray:
        z = (sums / np.maximum(counts, 1)[:, None] + self.bias) * self.temperature
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)


def train(texts: list[str], langs: list[str], seed: int = 7, epochs: int = EPOCHS) -> Model:
    labels = sorted(set(langs))
    rng = np.random.default_rng(seed)
    y = np.array([labels.index(x) for x in langs])
    vocab: dict[str, int] = {}

    docs = [np.array([vocab.setdefault(w, len(vocab)) for w in words_of(t)], np.int32) for t in texts]
    bucket, sizes = subwords_of(list(vocab))
    starts = np.cumsum(sizes) - sizes
    emb = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM))
    layer, bias = np.zeros((DIM, len(labels))), np.zeros(len(labels))
    shuffled = rng.permutation([i for i, d in enumerate(docs) if len(d)])
    check, learn = shuffled[: len(shuffled) // 5], shuffled[len(shuffled) // 5 :]
    weight = np.zeros(len(labels))
    for k in range(len(labels)):
        weight[k] = len(learn) / max(1, len(labels) * np.sum(y[learn] == k))
    steps, done, batch = epochs * max(1, -(-len(learn) // 32)), 0, 32
    for _ in range(epochs if len(learn) else 0):
        for at in range(0, len(learn), batch):
            rows = rng.permutation(learn)[:batch] if at == 0 else learn[at : at + batch]
            picks = []
            for i in rows:
                d, n = docs[i], int(rng.integers(2, WINDOW + 1))
                s = int(rng.integers(0, max(1, len(d) - n + 1)))
                picks.append(d[s : s + n])
            word = np.concatenate(picks)
            n_sub = sizes[word]
            doc_of = np.repeat(np.repeat(np.arange(len(rows)), [len(p) for p in picks]), n_sub)
            inside = np.arange(n_sub.sum()) - np.repeat(np.cumsum(n_sub) - n_sub, n_sub)
            b = bucket[np.repeat(starts[word], n_sub) + inside]
            per = np.bincount(doc_of, minlength=len(rows))
            x = np.add.reduceat(emb[b], np.cumsum(per) - per) / per[:, None]
            z = x @ layer + bias
            p = np.exp(z - z.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(rows)), y[rows]] -= 1
            p *= weight[y[rows]][:, None]
            rate = 0.5 * (1 - done / steps)
            back = (p @ layer.T) / per[:, None]
            layer -= rate * x.T @ p
            bias -= rate * p.sum(axis=0) / len(rows)
            hit, inv = np.unique(b, return_inverse=True)
            grad = np.zeros((len(hit), DIM))
            for j in range(DIM):
                grad[:, j] = np.bincount(inv, back[doc_of, j], minlength=len(hit))
            emb[hit] -= rate * grad
            done += 1
        learn = rng.permutation(learn)
    model = Model(labels, (emb @ layer).astype(np.float32), bias)
    if len(check):
        word_sum = np.zeros((len(vocab), len(labels)))
        for k in range(len(labels)):
            word_sum[:, k] = np.add.reduceat(model.table[bucket, k], starts) if len(vocab) else 0
        sums = np.array([word_sum[docs[i]].sum(axis=0) for i in check])
        counts = np.array([sizes[docs[i]].sum() for i in check])
        loss = []
        grid = [0.5, 0.7, 1.0, 1.4, 2.0, 3.0, 4.0]
        for t in grid:
            model.temperature = t
            loss.append(-np.log(model.probabilities(sums, counts)[np.arange(len(check)), y[check]] + 1e-12).mean())
        model.temperature = grid[int(np.argmin(loss))]
        top = model.probabilities(sums, counts).max(axis=1)
        model.reject_below = float(min(REJECT_MOST, np.quantile(top, REJECT_SHARE)))
    return model


class Scorer:
    def __init__(self, model: Model):
        self.model, self.memo = model, {}
        self.rows = np.zeros((0, len(model.labels) + 1), np.float32)

    def learn(self, words: list[str]) -> None:
        owner, bucket = subwords(words)
        new = np.empty((len(words), len(self.model.labels) + 1), np.float32)
        for k in range(len(self.model.labels)):
            new[:, k] = np.bincount(owner, self.model.table[bucket, k], minlength=len(words))
        new[:, -1] = np.bincount(owner, minlength=len(words))
        self.memo.update(zip(words, range(len(self.rows), len(self.rows) + len(words))))
        self.rows = np.concatenate([self.rows, new])

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        known = [t is not None and LETTER.search(t) is not None for t in texts]
        docs = [words_of(t) if k else [] for t, k in zip(texts, known)]
        need: set[str] = set().union(*docs)
        if len(self.memo) + len(need) > MEMO_WORDS:
            self.memo, self.rows = {}, self.rows[:0]
        new = [w for w in need if w not in self.memo]
        for at in range(0, len(new), 20_000):
            self.learn(new[at : at + 20_000])
        get, L = self.memo.__getitem__, len(self.model.labels)
        sums, counts = np.zeros((len(texts), L)), np.zeros(len(texts))
        for i, d in enumerate(docs):
            if d:
                r = self.rows[np.fromiter(map(get, d), np.int64, len(d))].sum(axis=0, dtype=np.float64)
                sums[i], counts[i] = r[:-1], r[-1]
        p = self.model.probabilities(sums, counts) if L else np.zeros((len(texts), 1))
        best = p.argmax(axis=1)
        score = np.where(np.array(known, bool) & bool(L), p[np.arange(len(texts)), best], 0.0)
        return [self.model.labels[b] if k and L else UNKNOWN for b, k in zip(best, known)], score


def fit(docs: DataFrame, train_rows: int = TRAIN_ROWS) -> Model:
    rows = docs.select("doc_id", "lang", "text").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    got = bounded_sample(rows, "lang", "doc_id", train_rows).orderBy("doc_id", "text").select("lang", "text").collect()
    return train([r["text"] for r in got], [r["lang"] for r in got])


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """docs' columns and lang_pred, score, rejected (und, or a calibrated score below the threshold)."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(model)  # BUCKETS x languages floats
    own = [c for c in docs.columns if c not in ("lang_pred", "score", "rejected")]
    docs = docs.select(*own)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = Scorer(held.value)
        for b in batches:
            texts = b.column("text").to_pylist()
            for lo, hi in sub_batches([t or "" for t in texts]):
                langs, score = s.predict(texts[lo:hi])
                part = b.slice(lo, hi - lo)
                cut = [x == UNKNOWN or v < held.value.reject_below for x, v in zip(langs, score)]
                yield pa.RecordBatch.from_arrays(
                    [*part.columns, pa.array(langs, pa.string()), pa.array(score, pa.float64()), pa.array(cut, pa.bool_())], [*own, "lang_pred", "score", "rejected"]
                )

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(tidied(run), f"{fields}, lang_pred string, score double, rejected boolean")
