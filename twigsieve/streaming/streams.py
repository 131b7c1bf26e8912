"""Messages and profile changes as streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from twigsieve.operators import filters
from twigsieve.operators.manager import ProfileManager
from twigsieve.operators.trees import event_trees
from twigsieve.runtime import scratch_path, table


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append", label: str = "stream") -> DataFrame:
    """Run a stream over what there is now, and read its result: append goes to files, other modes to the last batch's table."""
    spark = stream.sparkSession
    out, ckpt = scratch_path(spark, label), scratch_path(spark, f"{label}-checkpoint")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", ckpt).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    held: dict[str, str] = {}

    def keep(batch: DataFrame, n: int) -> None:
        held["path"] = f"{out}/{n}"
        batch.write.mode("overwrite").parquet(held["path"])

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", ckpt).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(held["path"])


def latest(stream: DataFrame, *keys: str) -> DataFrame:
    """A stream in update mode, run over what there is now: the last row of each key."""
    spark, out, ckpt = stream.sparkSession, scratch_path(stream.sparkSession, "updates"), scratch_path(stream.sparkSession, "updates-checkpoint")

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={n}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", ckpt).outputMode("update").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(StructType([*stream.schema.fields, StructField("batch", IntegerType())])).parquet(out)
    others = [c for c in stream.columns if c not in keys]
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch").alias("x"))
    return last.select(*keys, *[F.col(f"x.{c}").alias(c) for c in others])


def user_totals(events: DataFrame) -> DataFrame:
    """user_id, events, purchases so far, by a state of two numbers for each user."""

    def step(key, batches, state):
        import pandas as pd

        n, p = state.get if state.exists else (0, 0)
        for pdf in batches:
            n, p = n + len(pdf), p + int((pdf["event_type"] == "purchase").sum())
        state.update((n, p))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "purchases": [p]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, events long, purchases long", "events long, purchases long", "update", "NoTimeout")


def apply_changes(changes: DataFrame, manager: ProfileManager) -> None:
    """A stream of profile changes; each micro-batch makes a version."""

    def one(batch: DataFrame, n: int) -> None:
        if batch.limit(1).count():
            manager.apply(batch)

    changes.writeStream.foreachBatch(one).option("checkpointLocation", scratch_path(changes.sparkSession, "changes-checkpoint")).trigger(availableNow=True).start().awaitTermination()


def match_stream(messages: DataFrame, profiles: DataFrame, **options) -> DataFrame:
    """Packed trees of a stream against one version of the profiles: the broadcast block is fixed when the plan is made."""
    return filters.match(messages, profiles, **options)


def match_batches(spark: SparkSession, messages: DataFrame, manager: ProfileManager, changes: dict[int, DataFrame] | None = None, **options) -> DataFrame:
    """Every micro-batch is a batch of documents for the batch method, against the registry's version at its start.

    changes: micro-batch -> profile changes that come before it. The version used is written beside each match, and a
    batch that is replayed overwrites its own rows.
    """
    out, ckpt = scratch_path(spark, "match-batches"), scratch_path(spark, "match-batches-checkpoint")

    def one(batch: DataFrame, n: int) -> None:
        if changes and n in changes:
            manager.apply(changes[n])
        got = filters.match(batch, manager.snapshot(), method=options.get("method", "envelope_batch"))
        got.withColumn("version", F.lit(manager.version)).write.mode("overwrite").parquet(f"{out}/batch={n}")

    messages.writeStream.foreachBatch(one).option("checkpointLocation", ckpt).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("doc_id long, profile_id long, version int, batch int").parquet(out)


def event_matches(spark: SparkSession, sf_dir: str, profiles: DataFrame) -> DataFrame:
    return match_stream(event_trees(event_stream(spark, sf_dir)), profiles)
