"""The same operations for SQL users: temporary functions, a table function and an aggregate."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from twigsieve.runtime import ship_package

SQL_FUNCTIONS = {
    "is_subsequence": "(s ARRAY<STRING>, d ARRAY<STRING>) RETURNS BOOLEAN RETURN aggregate(d, 0, (p, x) -> p + if(x = get(s, p), 1, 0)) = size(s)",
    "envelope_hits": "(lo ARRAY<INT>, hi ARRAY<INT>, d ARRAY<INT>) RETURNS BOOLEAN RETURN aggregate(d, 0, (p, x) -> p + if(x >= get(lo, p) AND x <= get(hi, p), 1, 0)) = size(lo)",
}


def register(spark: SparkSession) -> None:
    ship_package(spark)
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("shred", shred_function())
    spark.udtf.register("run_automaton", automaton_function())
    spark.udf.register("envelope_low", F.pandas_udf(envelope_low, "array<int>"))
    spark.udf.register("envelope_high", F.pandas_udf(envelope_high, "array<int>"))


def _by_place(seqs: pd.Series) -> tuple[np.ndarray, np.ndarray]:
    """(places' begins, symbols by place) over a group of sequences."""
    flat = np.concatenate([np.asarray(s) for s in seqs]) if len(seqs) else np.zeros(0, np.int64)
    place = np.concatenate([np.arange(len(s)) for s in seqs]) if len(seqs) else np.zeros(0, np.int64)
    order = np.argsort(place, kind="stable")
    return np.flatnonzero(np.diff(place[order], prepend=-1)), flat[order]


def envelope_low(seqs: pd.Series) -> list:
    """Smallest symbol at each position over a group of sequences."""
    at, flat = _by_place(seqs)
    return np.minimum.reduceat(flat, at).tolist() if len(at) else []


def envelope_high(seqs: pd.Series) -> list:
    """Largest symbol at each position over a group of sequences."""
    at, flat = _by_place(seqs)
    return np.maximum.reduceat(flat, at).tolist() if len(at) else []


def automaton_function():
    class RunAutomaton:
        """run_automaton(labels, depths, xpaths): the numbers of the paths that the document has."""

        def __init__(self):
            self.built: dict = {}

        def eval(self, labels: list, depths: list, xpaths: list):
            from twigsieve.operators import automaton, profiles

            key = tuple(xpaths)
            if key not in self.built:
                chains = [(k, no, c) for k, x in enumerate(xpaths) for no, c in enumerate(profiles.chains(profiles.parse(x)))]
                self.built[key] = automaton.build(chains)
            found, _ = automaton.run(self.built[key], list(labels), list(depths))
            for k in sorted({k for k, _ in found}):
                yield (k,)

    return F.udtf(RunAutomaton, returnType="profile_id int")


def shred_function():
    class Shred:
        """shred(xml, mode): a row for each element."""

        def eval(self, xml: str, mode: str):
            from twigsieve.sources.xml import packed

            labels, depths, _ = packed(xml, mode)
            for i, (label, d) in enumerate(zip(labels, depths)):
                yield i, d, label

    return F.udtf(Shred, returnType="pre int, depth int, label string")
