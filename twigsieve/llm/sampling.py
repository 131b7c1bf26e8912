"""Held-out rule and bounded, spread samples of labelled rows for training."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

MOST_LABELS = 10_000


def held_out(doc_id: Column) -> Column:
    """crc32 of the id as text, mod 4, is 2. A null id is never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def bounded_sample(rows: DataFrame, label: str, key: str, most: int) -> DataFrame:
    """At most `most` rows of each label, chosen by a hash of key; adds `weight`, the rows each stands for.

    A hash thins each label to about twice as many first, so that only those are ordered; rows of one key beyond the
    bound go, too. The counts come to the driver: a row per label, MOST_LABELS at most.
    """
    counts = rows.where(F.col(label).isNotNull()).groupBy(F.col(label).alias("of")).agg(F.count("*").alias("there"))
    got = counts.limit(MOST_LABELS + 1).collect()
    if len(got) > MOST_LABELS:
        raise ValueError(f"over {MOST_LABELS} labels in {label}")
    counts = F.broadcast(rows.sparkSession.createDataFrame(got, counts.schema))
    draw = F.pmod(F.xxhash64(F.lit(17), F.col(key)), F.lit(1 << 30)) / float(1 << 30)
    thin = rows.withColumn("draw", draw).join(counts, F.col(label) == F.col("of")).where(F.col("draw") * F.col("there") < 2 * most + 20)
    place = F.row_number().over(W.partitionBy(label).orderBy("draw", key))
    kept = thin.withColumn("place", place).where(F.col("place") <= most)
    return kept.withColumn("weight", F.greatest(F.lit(1.0), F.col("there") / most)).drop("draw", "of", "there", "place")
