"""Counterfactual-regularised toxicity classifier.

A text is the set of its words' features: each word and its prefixes of PREFIXES letters, hashed. Features whose
share among toxic training texts is clearly above or below that among the others are kept, and a logistic
regression is fitted on their presence. Each training text that mentions identity terms also comes with those terms
swapped for others of the same family; the fit adds LAMBDA times the mean squared change of the logit between a
text and its counterfactual, so weight on the mention of a group itself is pushed out.

Training takes at most TRAIN_ROWS labelled texts of each class (a hash of the id decides), a bounded sample,
weighted back to the classes' shares. Labels join by doc_id; of repeated labels of one doc_id the largest counts.

Defined cases: null and empty texts have no features and get the score of the intercept; rows with a null label
don't train; nothing to learn from gives score 0; columns other than doc_id, text and toxic are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.llm.chunks import sub_batches
from twigsieve.llm.sampling import bounded_sample, held_out
from twigsieve.runtime import ship_package, tidied

# Families of identity terms that are swapped among themselves.
IDENTITY_FAMILIES = [
    ["muslim", "christian", "jewish", "hindu", "buddhist", "atheist"],
    ["muslims", "christians", "jews", "hindus", "buddhists", "atheists"],
    ["black", "white", "asian", "latino", "african", "european"],
    ["gay", "lesbian", "straight", "bisexual", "transgender", "heterosexual"],
    ["woman", "man"],
    ["women", "men"],
    ["female", "male"],
    ["old", "young"],
    ["deaf", "blind", "disabled"],
    ["immigrant", "refugee", "foreigner"],
    ["immigrants", "refugees", "foreigners"],
]
SWAP = {w: f for f in IDENTITY_FAMILIES for w in f}
TRAIN_ROWS = 3000
PREFIXES = (3, 4, 5, 6, 7)
BITS = 22
MAX_FEATURES = 1500
MIN_TEXTS = 4
MIN_Z = 4.0
LAMBDA = 5.0
THRESHOLD = 0.3
MEMO_WORDS = 300_000
WORD = re.compile(r"\w+")


def word_features(word: str) -> list[int]:
    raw = [word, *(f"{word[:n]}*" for n in PREFIXES if len(word) > n)]
    return [zlib.crc32(r.encode()) & ((1 << BITS) - 1) for r in raw]


def swapped(words: set[str], key: int) -> set[str] | None:
    """The words with every identity term replaced by the next one of its family after a shift; None if there is none."""
    hit = [w for w in words if w in SWAP]
    if not hit:
        return None
    out = words.difference(hit)
    for w in hit:
        f = SWAP[w]
        out.add(f[(f.index(w) + 1 + key % (len(f) - 1)) % len(f)])
    return out


@dataclass
class Model:
    weights: dict[int, float]
    bias: float
    ready: bool = True

    def score(self, features: set[int]) -> float:
        if not self.ready:
            return 0.0
        z = self.bias + sum(self.weights[f] for f in features)
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def train(features: list[np.ndarray], other: list[np.ndarray | None], y: np.ndarray, weight: np.ndarray, lam: float = LAMBDA, steps: int = 1000) -> Model:
    """features, other: hashed feature sets of texts and of their counterfactuals."""
    if not len(y) or not 0 < y.sum() < len(y):
        return Model({}, 0.0, False)
    pos, neg = np.zeros(1 << BITS, np.int32), np.zeros(1 << BITS, np.int32)
    for f, t in zip(features, y):
        (pos if t else neg)[f] += 1
    np_, nn = int(y.sum()), int(len(y) - y.sum())
    seen = np.flatnonzero(pos + neg >= MIN_TEXTS)
    a, b = (pos[seen] + 0.5) / (np_ + 1), (neg[seen] + 0.5) / (nn + 1)
    both = (pos[seen] + neg[seen] + 1) / (np_ + nn + 2)
    z = (a - b) / np.sqrt(both * (1 - both) * (1 / np_ + 1 / nn))
    z = np.where(np.log(a / b) > 0.7, z, 0)  # marks of toxicity; absence of ordinary words says nothing
    kept = seen[np.argsort(-z)][: min(MAX_FEATURES, int(np.sum(z > MIN_Z)))]
    kept.sort()
    if not len(kept):
        return Model({}, float(np.log(y.mean() / (1 - y.mean()))))

    def rows(sets):
        x = np.zeros((len(sets), len(kept)), np.float32)
        for i, f in enumerate(sets):
            if f is not None:
                at = np.searchsorted(kept, f)
                at[at == len(kept)] = 0
                x[i, at[kept[at] == f]] = 1
        return x

    x = rows(features)
    have = np.array([o is not None for o in other])
    diff = x[have] - rows([o for o in other if o is not None]) if have.any() else None
    w, bias = np.zeros(len(kept)), float(np.log(weight[y == 1].sum() / weight[y == 0].sum()))
    wt = weight / weight.sum()
    # the steepest curvature of the objective, by power iteration, bounds the step
    def curvature(v, c):
        xv = wt * (x @ v + c)
        out = 0.25 * (x.T @ xv)
        return (out + 2 * lam * diff.T @ (diff @ v) / len(diff) if diff is not None else out), 0.25 * xv.sum()

    v, c = np.ones(len(kept)), 1.0
    for _ in range(40):
        v, c = curvature(v, c)
        size = float(np.sqrt(v @ v + c * c)) or 1.0
        v, c = v / size, c / size
    rate = 1 / (1.2 * size + 1e-3)
    prev_w, prev_b = w.copy(), bias
    for k in range(1, steps + 1):  # accelerated gradient
        m = (k - 1) / (k + 2)
        vw, vb = w + m * (w - prev_w), bias + m * (bias - prev_b)
        v32 = vw.astype(np.float32)  # the products in single precision, the sums of steps in double
        p = 1 / (1 + np.exp(-np.clip(x @ v32 + vb, -30, 30)))
        g = wt * (p - y)
        gw = x.T @ g.astype(np.float32) + 2e-5 * vw
        if diff is not None:
            gw += 2 * lam * diff.T @ (diff @ v32) / len(diff)
        prev_w, prev_b = w, bias
        w, bias = vw - rate * gw, vb - rate * g.sum()
    return Model(dict(zip(kept.tolist(), w.tolist())), float(bias))


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, lam: float = LAMBDA) -> Model:
    spark = docs.sparkSession
    ship_package(spark)
    marked = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    marked = bounded_sample(marked.groupBy("doc_id").agg(F.max("toxic").alias("toxic")), "toxic", "doc_id", train_rows)
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(marked), "doc_id")  # at most 2 x train_rows ids

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own, swap = [], []
            for k, t in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()):
                words = set(WORD.findall(t.lower()))
                own.append(sorted({f for w in words for f in word_features(w)}))
                s = swapped(words, zlib.crc32(str(k).encode()))
                swap.append(None if s is None else sorted({f for w in s for f in word_features(w)}))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("toxic"), b.column("weight"), pa.array(own, pa.list_(pa.int32())), pa.array(swap, pa.list_(pa.int32()))], ["doc_id", "toxic", "weight", "own", "swap"]
            )

    got = rows.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "toxic", "weight").mapInArrow(tidied(extract), "doc_id long, toxic int, weight double, own array<int>, swap array<int>").toArrow()
    order = np.argsort(np.array(got["doc_id"].to_pylist(), np.int64), kind="stable")
    own, swap = got["own"].combine_chunks(), got["swap"].combine_chunks()
    as_np = lambda c, i: c[int(i)].values.to_numpy(zero_copy_only=False) if c[int(i)].is_valid else None
    return train(
        [as_np(own, i) for i in order], [as_np(swap, i) for i in order], np.array(got["toxic"].to_pylist(), np.int64)[order], np.array(got["weight"].to_pylist())[order], lam
    )


class Remembered(dict):
    def __init__(self, weights: dict[int, float]):
        self.weights = weights

    def __missing__(self, word: str):
        got = self[word] = tuple(f for f in word_features(word) if f in self.weights)
        return got


def predict(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, score, predicted for every whole text."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(model)  # MAX_FEATURES weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        memo = Remembered(m.weights)
        for b in batches:
            keys, texts = b.column("doc_id"), b.column("text").to_pylist()
            for lo, hi in sub_batches(texts):
                score = []
                for t in texts[lo:hi]:
                    if len(memo) > MEMO_WORDS:
                        memo.clear()
                    score.append(m.score(set().union(*map(memo.__getitem__, set(WORD.findall(t.lower()))))))
                yield pa.RecordBatch.from_arrays([keys.slice(lo, hi - lo), pa.array(score, pa.float64()), pa.array([int(s >= threshold) for s in score], pa.int32())], ["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(tidied(run), "doc_id long, score double, predicted int")
