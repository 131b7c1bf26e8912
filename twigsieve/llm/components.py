"""Connected components of an edge table, by minimum labels with pointer jumping; nothing is collected but a count."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.runtime import on_disk


def components(edges: DataFrame, label: str = "components") -> DataFrame:
    """edges(a, b) -> (node, comp) for every node on an edge; comp is the smallest node of its component.

    A round gives each node the smallest label among its neighbours' and its own (partial aggregation takes care of
    hubs), then the label of its label. Rounds end when nothing changes; each is written to the shared folder.
    """
    both = on_disk(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a != b").distinct(), f"{label}-edges", small=True)
    labels = on_disk(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("comp")), label, small=True)
    while True:
        near = both.join(labels, F.col("b") == F.col("node")).groupBy("a").agg(F.min("comp").alias("near"))
        merged = labels.join(near, F.col("node") == F.col("a"), "left").select("node", "comp", F.least("comp", "near").alias("low"))
        jumps = labels.select(F.col("node").alias("via"), F.col("comp").alias("beyond"))
        new = on_disk(
            merged.join(jumps, F.col("low") == F.col("via"), "left").select("node", F.least("low", "beyond").alias("comp"), (F.least("low", "beyond") != F.col("comp")).alias("moved")), label, small=True
        )
        moved = new.where("moved").limit(1).count()
        labels = new.select("node", "comp")
        if not moved:
            return labels
