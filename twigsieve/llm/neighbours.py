"""Nearest neighbours by collision counting over single projections with virtual rehashing.

Vectors are dealt by a hash of their id into blocks. In a block each of PROJECTIONS random lines gives one sorted
array of (projection, vector). For a query a window centred on its own projection is opened in every array; windows
double (virtual rehashing: no new tables), and each array entry that a window newly covers is a collision. A vector
with THRESHOLD collisions is verified by its exact distance. A query stops at the radius where at least k verified
vectors lie within the radius that the windows stand for, or enough vectors were verified; its k best of the block
go on, and the k best over all blocks are the answer. Every vector is in one block, and every query visits every
block: a task holds one block and queries stream through it, so memory is bounded by the block. Vectors are repeated
only where there are fewer blocks than cores.

Defined cases: vectors that are null, zero, or hold null or non-finite components take no part as query or
candidate; vectors meet only vectors of their own length; equal distances order by smaller id; a vector under several
ids is a candidate under each; rows that repeat id and vector count once; of different vectors under one query id the
least (by components) asks, so each id has one answer, and none of them is its candidate; a null id takes no part;
fewer than k candidates are all returned; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.runtime import ship_package, tidied

BLOCK = 16384
PROJECTIONS = 96
THRESHOLD = 57
ENOUGH = 0.2
START = 0.25


def usable(v: Column) -> Column:
    """Neither null nor zero, all components there and finite."""
    return F.coalesce(
        F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0), F.lit(False)
    )


class Block:
    """Sorted single projections of one block of vectors."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, projections: int = PROJECTIONS, seed: int = 11):
        self.ids, self.vectors = ids, vectors
        self.lines = np.random.default_rng(seed).standard_normal((vectors.shape[1], projections))
        p = vectors @ self.lines
        self.order = np.argsort(p, axis=0, kind="stable").T.copy()
        self.sorted = np.take_along_axis(p, self.order.T, axis=0).T.copy()
        # unit of the windows: a distance that nearest vectors of this block have
        probe = vectors[:: max(1, len(vectors) // 16)][:16]
        d = np.sqrt(((probe[:, None, :] - vectors[None, : 2048, :]) ** 2).sum(-1))
        d = d[d > 0]
        self.unit = float(np.quantile(d, 0.01)) if len(d) else 1.0

    def search(self, qid: int, q: np.ndarray, k: int, threshold: int, enough: float) -> tuple[np.ndarray, np.ndarray]:
        n = len(self.ids)
        own = q @ self.lines
        m = len(own)
        lo = np.array([np.searchsorted(self.sorted[j], own[j]) for j in range(m)])
        hi = lo.copy()
        counts = np.zeros(n, np.int16)
        verified = np.zeros(n, bool)
        found_i, found_d = np.zeros(0, np.int64), np.zeros(0)
        radius, target = START * self.unit, max(4 * k, int(enough * n))
        while True:
            new = []
            for j in range(m):
                a = np.searchsorted(self.sorted[j], own[j] - radius)
                b = np.searchsorted(self.sorted[j], own[j] + radius, side="right")
                new += [self.order[j, a : lo[j]], self.order[j, hi[j] : b]]
                lo[j], hi[j] = min(a, lo[j]), max(b, hi[j])
            counts += np.bincount(np.concatenate(new), minlength=n).astype(np.int16)
            hit = np.flatnonzero((counts >= threshold) & ~verified)
            verified[hit] = True
            hit = hit[self.ids[hit] != qid]
            if len(hit):
                d = np.sqrt(((self.vectors[hit] - q) ** 2).sum(axis=1))
                found_i, found_d = np.append(found_i, hit), np.append(found_d, d)
            done = len(found_d) >= k and (np.partition(found_d, k - 1)[k - 1] <= radius or len(found_d) >= target)
            if done or verified.all():
                break
            radius *= 1.5
        best = np.lexsort((self.ids[found_i], found_d))[:k]
        return self.ids[found_i][best], found_d[best]


def nearest(vectors: DataFrame, is_query: Column, k: int = 10, block: int = BLOCK, threshold: int = THRESHOLD, enough: float = ENOUGH) -> DataFrame:
    """vectors(vec_id, embedding): query_id, rank, vec_id, score for each query's k nearest."""
    spark = vectors.sparkSession
    ship_package(spark)
    rows = vectors.where(usable(F.col("embedding")) & F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"), is_query.alias("is_query"))
    blocks = max(1, -(-rows.count() // block))
    shares = max(1, -(-2 * spark.sparkContext.defaultParallelism // blocks))  # of the queries
    h = F.xxhash64("vec_id", F.lit(5))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    data = rows.select("vec_id", "v", F.pmod(h, F.lit(blocks)).alias("block"), every(shares).alias("share"), F.lit(0).alias("asks"))
    queries = rows.where("is_query").select("vec_id", "v", every(blocks).alias("block"), F.pmod(h, F.lit(shares)).alias("share"), F.lit(1).alias("asks"))
    dealt = data.unionByName(queries.select(*data.columns)).repartition(blocks * shares, "block", "share").sortWithinPartitions("block", "share", "asks", "vec_id", "v")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, built, last = None, {}, {}, None
        for b in (b.slice(at, 2000) for b in batches for at in range(0, b.num_rows, 2000)):
            out: list[tuple[int, np.ndarray, np.ndarray]] = []
            ids, asks = b.column("vec_id").to_numpy(), b.column("asks").to_numpy()
            places = zip(b.column("block").to_pylist(), b.column("share").to_pylist())
            for i, (place, x) in enumerate(zip(places, b.column("v"))):
                if place != now:
                    now, held, built, last = place, {}, {}, None
                v = x.values.to_numpy()
                if not asks[i]:
                    own = held.setdefault(len(v), ([], []))
                    if not own[0] or own[0][-1] != ids[i] or not np.array_equal(own[1][-1], v):
                        own[0].append(int(ids[i]))
                        own[1].append(v)
                elif ids[i] != last:
                    last = ids[i]
                    if len(v) not in held:
                        continue
                    if len(v) not in built:
                        built[len(v)] = Block(np.array(held[len(v)][0], np.int64), np.stack(held[len(v)][1]))
                        held[len(v)] = ([], [])
                    out.append((int(ids[i]), *built[len(v)].search(int(ids[i]), v, k, threshold, enough)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat([q for q, _, _ in out], [len(f) for _, f, _ in out]), pa.int64()), pa.array(np.concatenate([f for _, f, _ in out])), pa.array(np.concatenate([d for _, _, d in out]))], ["query_id", "vec_id", "score"])

    partial = dealt.mapInArrow(tidied(meet), "query_id long, vec_id long, score double")
    w = W.partitionBy("query_id").orderBy("score", "vec_id")
    return partial.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
