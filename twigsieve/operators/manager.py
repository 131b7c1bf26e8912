"""The profile registry: versions of a profile table in the shared folder; searches read one version throughout."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.operators.profiles import parse
from twigsieve.runtime import scratch_path

SCHEMA = "profile_id long, xpath string, destination string, active boolean"
CHANGE = "seq long, op string, profile_id long, xpath string, destination string"


def apply_changes(profiles: DataFrame, changes: DataFrame) -> DataFrame:
    """The table after changes(seq, op subscribe|unsubscribe|modify, ...): the last change of a profile counts."""
    w = W.partitionBy("profile_id").orderBy(F.desc("seq"))
    last = changes.withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")
    kept = profiles.join(last.select("profile_id"), "profile_id", "left_anti")
    new = last.where("op != 'unsubscribe'").select("profile_id", "xpath", "destination", F.lit(True).alias("active"))
    return kept.select("profile_id", "xpath", "destination", "active").unionByName(new)


class ProfileManager:
    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path, self.version = spark, path or scratch_path(spark, "profiles"), 0
        spark.createDataFrame([], SCHEMA).write.parquet(self._at(0))

    def _at(self, version: int) -> str:
        return f"{self.path}/v{version:08d}"

    def snapshot(self, version: int | None = None) -> DataFrame:
        return self.spark.read.schema(SCHEMA).parquet(self._at(self.version if version is None else version))

    def apply(self, changes: DataFrame) -> int:
        """Write the next version; the current one stays readable for searches under way."""
        apply_changes(self.snapshot(), changes).write.parquet(self._at(self.version + 1))
        self.version += 1
        return self.version

    def _one(self, op: str, profile_id: int, xpath: str | None, destination: str | None) -> int:
        if xpath is not None:
            parse(xpath)
        return self.apply(self.spark.createDataFrame([(0, op, profile_id, xpath, destination)], CHANGE))

    def subscribe(self, profile_id: int, xpath: str, destination: str) -> int:
        return self._one("subscribe", profile_id, xpath, destination)

    def modify(self, profile_id: int, xpath: str, destination: str) -> int:
        return self._one("modify", profile_id, xpath, destination)

    def unsubscribe(self, profile_id: int) -> int:
        return self._one("unsubscribe", profile_id, None, None)
