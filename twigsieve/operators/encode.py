"""Symbols and Pruefer sequences of packed trees."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNKNOWN = 0


def symbols(labels: DataFrame, order: str = "alpha") -> DataFrame:
    """labels(label, n) -> (label, sym): dense from 1 in the chosen order, which changes pruning and never answers.

    The rank runs over the distinct labels only: the vocabulary of tags, not the data.
    """
    from pyspark.sql import Window as W

    by = {"alpha": ["label"], "frequency": [F.desc("n"), "label"], "first_seen": ["first", "label"]}[order]
    return labels.select("label", F.row_number().over(W.orderBy(*by)).alias("sym"))


def label_counts(docs: DataFrame) -> DataFrame:
    """label, n, first (the smallest doc_id that has it)."""
    return docs.select("doc_id", F.explode("labels").alias("label")).groupBy("label").agg(F.count("*").alias("n"), F.min("doc_id").alias("first"))


def _parents() -> Column:
    return F.transform("depths", lambda d, i: F.when(d > 0, i - F.array_position(F.reverse(F.slice("depths", F.lit(1), i)), d - 1)).cast("int"))


def _postorder() -> Column:
    """Node numbers in postorder: a fold over the depths with a stack of open nodes."""
    zero = F.expr("named_struct('open', cast(array() AS array<int>), 'done', cast(array() AS array<int>))")
    numbered = F.transform("depths", lambda d, i: F.struct(d.alias("d"), i.alias("i")))

    def step(acc, x):
        keep = F.slice(acc["open"], F.lit(1), x["d"])
        closed = F.reverse(F.slice(acc["open"], x["d"] + 1, F.size(acc["open"])))
        return F.struct(F.concat(keep, F.array(x["i"])).alias("open"), F.concat(acc["done"], closed).alias("done"))

    return F.aggregate(numbered, zero, step, lambda acc: F.concat(acc["done"], F.reverse(acc["open"])))


def with_postorder(docs: DataFrame) -> DataFrame:
    return docs.withColumns({"parents": _parents(), "order": _postorder()})


def _emit(item) -> Column:
    """What each node gives in postorder: itself if a leaf, and its parent unless it is the root."""
    none = F.array_repeat(item(F.lit(0)), 0)

    def of(i: Column) -> Column:
        leaf = F.coalesce(F.get("depths", i + 1), F.lit(-1)) <= F.get("depths", i)
        up = F.get("parents", i)
        return F.concat(F.when(leaf, F.array(item(i))).otherwise(none), F.when(up.isNotNull(), F.array(item(up))).otherwise(none))

    return F.flatten(F.transform("order", of))


def lps(docs: DataFrame) -> DataFrame:
    """doc_id, seq array<string>: labelled sequences, by array expressions only."""
    return with_postorder(docs).select("doc_id", _emit(lambda i: F.get("labels", i)).alias("seq"))


def nps(docs: DataFrame) -> DataFrame:
    """doc_id, seq array<int>: preorder numbers (from 0) in the labels' place."""
    return with_postorder(docs).select("doc_id", _emit(lambda i: i).alias("seq"))


def prufer_classic(docs: DataFrame) -> DataFrame:
    """doc_id, seq array<int>: the code without leaves and without the last step: parents in postorder of all nodes but
    the root and its last child's; n - 2 long."""
    x = with_postorder(docs)
    ups = F.filter(F.transform("order", lambda i: F.get("parents", i)), lambda u: u.isNotNull())
    return x.select("doc_id", F.slice(ups, F.lit(1), F.greatest(F.size(ups) - 1, F.lit(0))).alias("seq"))


def as_symbols(seqs: DataFrame, dictionary: dict[str, int]) -> DataFrame:
    """Labels to symbols through a literal map: the profiles' vocabulary; other labels become UNKNOWN."""
    m = F.create_map(*[F.lit(x) for kv in dictionary.items() for x in kv]) if dictionary else F.expr("cast(map() as map<string,int>)")
    return seqs.withColumn("seq", F.transform("seq", lambda s: F.coalesce(m[s], F.lit(UNKNOWN))))


def numbered(docs: DataFrame, dictionary: dict[str, int]) -> DataFrame:
    """doc_id, seq array<int>, s: labelled sequences in the dictionary's symbols, and the same with a character for each
    (functions.match.FIRST onward). Labels the dictionary doesn't have are left out, which changes no subsequence of
    symbols. On arrays, a batch at a time."""
    import pyarrow as pa

    from twigsieve.functions.match import FIRST
    from twigsieve.operators.columns import DocBatch
    from twigsieve.runtime import ship_package

    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            docs_ = DocBatch(b.column("labels"), b.column("depths"))
            flat, ends = docs_.sequences(docs_.symbols(dictionary.get, UNKNOWN))
            known = flat != UNKNOWN
            ends = np.concatenate([[0], np.cumsum(known)])[ends]
            flat = flat[known].astype(np.int32)
            letters = "".join(map(chr, (flat + FIRST).tolist()))
            texts = [letters[i:j] for i, j in zip(ends[:-1].tolist(), ends[1:].tolist())]
            seqs = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), seqs, pa.array(texts, pa.string())], ["doc_id", "seq", "s"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "labels", "depths").mapInArrow(run, "doc_id long, seq array<int>, s string")


def decode(numbers: list[int], labels: list[str]) -> list[tuple[int, int | None, str]]:
    """(pre, parent, label) of the tree that a numbered and a labelled sequence encode.

    Numbers are in preorder, so one above all before it is a new leaf, and any other is the parent of the node last
    completed.
    """
    parent: dict[int, int] = {}
    top, now = -1, None
    for n in numbers:
        if n > top:
            top = n
        else:
            parent[now] = n
        now = n
    label = dict(zip(numbers, labels))
    return [(n, parent.get(n), label[n]) for n in sorted(label)]


# One tree at a time, for the Arrow engines


def parents_of(depths: np.ndarray) -> np.ndarray:
    stack, out = [], np.empty(len(depths), np.int64)
    for i, d in enumerate(depths.tolist()):
        del stack[d:]
        out[i] = stack[-1] if stack else -1
        stack.append(i)
    return out


def sequence_of(symbols_: list, depths: list[int]) -> list:
    """Labelled sequence in one pass over the depths."""
    out, stack = [], []
    n = len(depths)
    for i in range(n + 1):
        d = depths[i] if i < n else 0
        while len(stack) > d or (i == n and stack):
            k = stack.pop()
            if k == n - 1 or depths[k + 1] <= depths[k]:
                out.append(symbols_[k])
            if stack:
                out.append(symbols_[stack[-1]])
        if i < n:
            stack.append(i)
    return out
