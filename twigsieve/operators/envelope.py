"""Sequence envelopes: per position the smallest and largest symbol of a group of sequences.

Sequences of unequal length: a position takes only the members that have it; a match uses the first min_len positions
of a profile envelope, and all max_len positions of a document envelope.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ENVELOPE = "lo array<int>, hi array<int>, min_len int, max_len int"


def of_groups(rows: DataFrame, *keys: str, lo: str = "seq", hi: str | None = None, low_len: Column | None = None) -> DataFrame:
    """keys, lo, hi, min_len, max_len, n_children: envelopes of sequences (hi None) or of envelopes.

    Two aggregations with partial sums: by (keys, position), then by keys.
    """
    zipped = F.arrays_zip(F.col(lo).alias("lo"), F.col(hi or lo).alias("hi"))
    low = F.size(lo) if low_len is None else low_len
    spread = rows.select(*keys, low.alias("low_len"), F.posexplode(zipped).alias("p", "x"))
    by_place = spread.groupBy(*keys, "p").agg(F.min("x.lo").alias("a"), F.max("x.hi").alias("b"))
    shape = rows.groupBy(*keys).agg(F.min(low).cast("int").alias("min_len"), F.max(F.size(lo)).cast("int").alias("max_len"), F.count("*").alias("n_children"))
    ends = by_place.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("p", "a", "b"))).alias("e"))
    return shape.join(ends, list(keys)).select(*keys, F.transform("e", lambda x: x["a"]).alias("lo"), F.transform("e", lambda x: x["b"]).alias("hi"), "min_len", "max_len", "n_children")


class Envelope:
    """The same in Python, for index nodes."""

    __slots__ = ("lo", "hi", "min_len", "max_len")

    def __init__(self, lo: list[int], hi: list[int], min_len: int, max_len: int):
        self.lo, self.hi, self.min_len, self.max_len = lo, hi, min_len, max_len

    @classmethod
    def of(cls, seq: list[int]) -> Envelope:
        return cls(list(seq), list(seq), len(seq), len(seq))

    @classmethod
    def merge(cls, parts: list[Envelope]) -> Envelope:
        n = max(p.max_len for p in parts)
        lo = [min(p.lo[i] for p in parts if p.max_len > i) for i in range(n)]
        hi = [max(p.hi[i] for p in parts if p.max_len > i) for i in range(n)]
        return cls(lo, hi, min(p.min_len for p in parts), n)

    def contains(self, other: Envelope) -> bool:
        return other.max_len <= self.max_len and other.min_len >= self.min_len and all(self.lo[i] <= other.lo[i] and other.hi[i] <= self.hi[i] for i in range(other.max_len))

    def margin(self) -> int:
        return sum(h - l + 1 for l, h in zip(self.lo, self.hi))

    def area(self) -> float:
        a = 1.0
        for l, h in zip(self.lo, self.hi):
            a *= h - l + 1
        return a

    def overlap(self, other: Envelope) -> int:
        return sum(max(0, min(self.hi[i], other.hi[i]) - max(self.lo[i], other.lo[i]) + 1) for i in range(min(self.max_len, other.max_len)))

    def hits(self, doc: list[int]) -> bool:
        p = 0
        for s in doc:
            if p == self.min_len:
                return True
            if self.lo[p] <= s <= self.hi[p]:
                p += 1
        return p == self.min_len

    def meets(self, doc: Envelope) -> bool:
        p = 0
        for l, h in zip(doc.lo, doc.hi):
            if p == self.min_len:
                return True
            if self.lo[p] <= h and l <= self.hi[p]:
                p += 1
        return p == self.min_len
