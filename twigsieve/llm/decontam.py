"""Benchmark decontamination by verbatim pieces of items and exact verification.

Texts are sequences of lower-cased words. An item of n words may be int(MAX_EDITS * n) edits away from a stretch of
the text. It is cut into one piece more than that, of equal lengths: an edit touches at most one piece, so at least
one piece stands in the stretch word for word, wherever the edits are. All pieces (1 to 5 words) are looked up at all
places of the text; where one stands, the item's least edit distance to any stretch around it decides, exactly. So
every leak within the bound is found.

Items are held by every task, in blocks of at most ITEM_BYTES, one pass over the documents for each block.

Defined cases: null or empty texts have no leak; an item of fewer than 5 words may have no edit, so it is one piece,
found word for word; items without a word (null texts, too) can't be found; equal distances order by item_id, nulls
first; repeated items each count; items with a null id take part under null; columns of docs stay, and columns
named like the results are replaced; empty tables on either side give no leak.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.llm.chunks import sub_batches
from twigsieve.runtime import ship_package, tidied

WORD = re.compile(r"\w+")
MAX_EDITS = 0.2
ITEM_BYTES = 32 << 20


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text.lower()) if text else []


def infix_distance(item: np.ndarray, text: np.ndarray) -> tuple[int, int]:
    """Least edit distance of item to any stretch of text, and where the best stretch ends."""
    n = len(text)
    row, ramp = np.zeros(n + 1, np.int64), np.arange(n + 1)
    for i, w in enumerate(item):
        new = np.empty(n + 1, np.int64)
        new[0] = i + 1
        new[1:] = np.minimum(row[:-1] + (text != w), row[1:] + 1)
        row = np.minimum.accumulate(new - ramp) + ramp  # steps along the text cost one each
    end = int(row.argmin())
    return int(row[end]), end


def pieces(n: int) -> list[tuple[int, int]]:
    """Where n words are cut so that one piece is untouched by as many edits as are allowed."""
    k = int(MAX_EDITS * n) + 1
    return [(n * j // k, n * (j + 1) // k) for j in range(k)]


class Vocabulary(dict):
    """Numbers of the items' words; any other word has one number."""

    def __missing__(self, word: str) -> int:
        return len(self)


class Index:
    """Tables over a block of items."""

    def __init__(self, items: list[tuple[int | None, str | None]]):
        self.items = [(k, w) for k, t in items if (w := words_of(t))]
        self.vocab = Vocabulary({w: i for i, w in enumerate(sorted({w for _, ws in self.items for w in ws}))})
        self.other = len(self.vocab)
        self.ids = [np.array([self.vocab[w] for w in ws], np.int64) for _, ws in self.items]
        stands: dict[tuple[int, ...], list[tuple[int, int]]] = {}
        for i, ws in enumerate(self.ids):
            for lo, hi in pieces(len(ws)):
                stands.setdefault(tuple(ws[lo:hi].tolist()), []).append((i, lo))
        # by the pieces' length: their first words, sorted keys, and what each key stands for
        self.keys: dict[int, tuple[np.ndarray, np.ndarray, list]] = {}
        for n in sorted({len(k) for k in stands}):
            own = [(k, v) for k, v in stands.items() if len(k) == n]
            rows = np.array([k for k, _ in own], np.int64)
            opens = np.zeros(self.other + 1, bool)
            opens[rows[:, 0]] = True
            h = self.pack(rows)
            order = np.argsort(h, kind="stable")
            self.keys[n] = (opens, h[order], [own[i][1] for i in order])

    def pack(self, picked: np.ndarray) -> np.ndarray:
        h = np.zeros(len(picked), np.uint64)
        for j in range(picked.shape[1]):
            h = (h ^ picked[:, j].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        return h

    def leaks(self, texts: list[str | None]) -> list[list[tuple[int | None, int, int, int]]]:
        """For each text (item id, first word, words, edit distance) of every item found; texts are searched together."""
        get, other = self.vocab.__getitem__, self.other
        docs = [np.array(list(map(get, words_of(t))), np.int64) for t in texts]
        ends = np.cumsum([len(d) + 1 for d in docs])  # one word of none between texts
        ids = np.concatenate([x for d in docs for x in (d, [other])]).astype(np.int64) if docs else np.zeros(0, np.int64)
        found: dict[tuple[int, int], set[int]] = {}
        for n, (opens, keys, stands) in self.keys.items():
            starts = np.flatnonzero(opens[ids[: max(0, len(ids) - n + 1)]])
            h = self.pack(ids[starts[:, None] + np.arange(n)])
            # keys of two pieces can be equal: all of them are looked at
            lo, hi = np.searchsorted(keys, h), np.searchsorted(keys, h, side="right")
            for k in np.flatnonzero(lo < hi).tolist():
                p = int(starts[k])
                d = int(np.searchsorted(ends, p, side="right"))
                for at in range(lo[k], hi[k]):
                    for i, s in stands[at]:
                        found.setdefault((d, i), set()).add(p - s - (int(ends[d - 1]) if d else 0))
        out: list[list] = [[] for _ in texts]
        for (d, i), begins in found.items():
            best = self.closest(i, docs[d], sorted(begins))
            if best is not None:
                out[d].append(best)
        return [sorted(x, key=lambda y: (y[3], y[0] is not None, y[0] or 0)) for x in out]

    def closest(self, i: int, ids: np.ndarray, begins: list[int]) -> tuple[int | None, int, int, int] | None:
        """The best stretch around the places where windows were found; neighbouring places are looked at once."""
        item = self.ids[i]
        most = int(MAX_EDITS * len(item))
        areas: list[list[int]] = []
        for b in begins:
            lo, hi = max(0, b - most), min(len(ids), b + len(item) + most)
            if areas and lo <= areas[-1][1]:
                areas[-1][1] = max(hi, areas[-1][1])
            else:
                areas.append([lo, hi])
        best = None
        mine = Counter(item.tolist())
        for lo, hi in areas:
            # within the bound, all but `most` of the item's words stand in the area
            area = Counter(ids[lo:hi].tolist())
            if sum(min(n, area[w]) for w, n in mine.items()) < len(item) - most:
                continue
            d, end = infix_distance(item, ids[lo:hi])
            if d <= most and (best is None or d < best[3]):
                best = (self.items[i][0], max(0, lo + end - len(item)), len(item), d)
        return best


def find_leaks(docs: DataFrame, items: DataFrame) -> DataFrame:
    """docs' columns and leaks array<struct<item_id, first_word, n_words, distance>>, the closest first."""
    spark = docs.sparkSession
    ship_package(spark)
    rows = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").alias("item_text"))
    size = rows.agg(F.sum(F.octet_length("item_text"))).first()[0] or 0
    blocks = max(1, -(-size // ITEM_BYTES))
    out = docs.select(*[c for c in docs.columns if c != "leaks"]).withColumn("leaks", F.expr("cast(array() as array<struct<item_id:bigint,first_word:int,n_words:int,distance:int>>)"))
    kind = pa.list_(pa.struct([("item_id", pa.int64()), ("first_word", pa.int32()), ("n_words", pa.int32()), ("distance", pa.int32())]))
    for k in range(blocks):
        part = rows.where(F.pmod(F.xxhash64("item_id", "item_text"), F.lit(blocks)) == k).orderBy("item_id", "item_text").collect()  # ITEM_BYTES, about
        held = spark.sparkContext.broadcast([(r[0], r[1]) for r in part])

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            index = Index(held.value)
            for b in batches:
                texts, old = b.column("text").to_pylist(), b.column("leaks").to_pylist()
                for lo, hi in sub_batches([t or "" for t in texts], 1_000_000):
                    got = [
                        sorted(was + [dict(zip(("item_id", "first_word", "n_words", "distance"), x)) for x in new], key=lambda x: x["distance"])
                        for was, new in zip(old[lo:hi], index.leaks(texts[lo:hi]))
                    ]
                    part = b.slice(lo, hi - lo)
                    yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(got, kind)], part.schema.names)

        out = out.mapInArrow(tidied(run), out.schema)
    return out
