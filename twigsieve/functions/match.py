"""Sequence predicates as Catalyst expressions: array folds, and string patterns for symbols as code points."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def is_subsequence(seq: Column, doc: Column) -> Column:
    """Is seq a subsequence of doc? The leftmost choice is the best, so one cursor is enough."""
    return F.aggregate(doc, F.lit(0), lambda p, s: p + F.when(s == F.get(seq, p), 1).otherwise(0)) == F.size(seq)


def has_ends(seq: Column, doc: Column) -> Column:
    """Are seq's first and last symbol in doc? Cheap, and false for most sequences that aren't subsequences."""
    return (F.size(seq) == 0) | (F.array_contains(doc, F.get(seq, F.lit(0))) & F.array_contains(doc, F.get(seq, F.size(seq) - 1)))


def envelope_hits(lo: Column, hi: Column, min_len: Column, doc: Column) -> Column:
    """Are there rising positions of doc inside lo..hi at each of the first min_len places?"""
    step = lambda p, s: p + F.when((p < min_len) & (s >= F.get(lo, p)) & (s <= F.get(hi, p)), 1).otherwise(0)
    return F.aggregate(doc, F.lit(0), step) == min_len


def envelopes_meet(lo: Column, hi: Column, min_len: Column, doc_lo: Column, doc_hi: Column) -> Column:
    """Could some sequence under the first envelope be a subsequence of one under the second?"""
    spans = F.arrays_zip(doc_lo.alias("lo"), doc_hi.alias("hi"))
    step = lambda p, d: p + F.when((p < min_len) & (F.get(lo, p) <= d["hi"]) & (d["lo"] <= F.get(hi, p)), 1).otherwise(0)
    return F.aggregate(spans, F.lit(0), step) == min_len


def envelope_contains(lo: Column, hi: Column, inner_lo: Column, inner_hi: Column) -> Column:
    """Does the first envelope hold the second at all of the second's places?"""
    pairs = F.arrays_zip(inner_lo.alias("lo"), inner_hi.alias("hi"))
    inside = F.transform(pairs, lambda x, i: F.coalesce((F.get(lo, i) <= x["lo"]) & (x["hi"] <= F.get(hi, i)), F.lit(False)))
    return F.forall(inside, lambda x: x)


FIRST = 0x4E00  # symbols as code points from here: one character each, in the symbols' order


def as_string(seq: Column) -> Column:
    """One character for each symbol; their byte order is the symbols' order."""
    one = lambda s: F.decode(F.unhex(F.lpad(F.hex((F.lit(FIRST) + s).cast("long")), 4, "0")), "UTF-16BE")
    return F.array_join(F.transform(seq, one), "")


def subsequence_pattern(seq: Column) -> Column:
    """A LIKE pattern over as_string."""
    return F.concat(F.lit("%"), F.array_join(F.transform(seq, lambda s: F.concat(as_string(F.array(s)), F.lit("%"))), ""))


def sequence_pattern(seq: Column) -> Column:
    """An RLIKE pattern over as_string that never goes back: the leftmost choice at each place is the best."""
    one = lambda s: F.concat(F.lit("[^"), as_string(F.array(s)), F.lit("]*+"), as_string(F.array(s)))
    return F.concat(F.lit("^"), F.array_join(F.transform(seq, one), ""))


def envelope_pattern(lo: Column, hi: Column, min_len: Column) -> Column:
    """An RLIKE pattern over as_string for the first min_len places; it never goes back either."""
    pairs = F.slice(F.arrays_zip(lo.alias("lo"), hi.alias("hi")), F.lit(1), min_len)
    span = lambda x: F.concat(as_string(F.array(x["lo"])), F.lit("-"), as_string(F.array(x["hi"])), F.lit("]"))
    return F.concat(F.lit("^"), F.array_join(F.transform(pairs, lambda x: F.concat(F.lit("[^"), span(x), F.lit("*+["), span(x))), ""))


def held(text: Column, patterns: list[tuple[int, str]]) -> Column:
    """The numbers of the RLIKE patterns that text has. They are literals, so each is compiled once, not for each row."""
    return F.array_compact(F.array(*[F.when(text.rlike(p), F.lit(i)) for i, p in patterns])) if patterns else F.expr("cast(array() AS array<int>)")
