"""Headline timings as one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the local cores, BENCH_PROFILES the profiles.

Times are of matching alone: messages and profiles are read from written tables, as the published times leave parsing out.
"""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, *filter(None, [os.environ.get("PYTHONPATH")])])

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from twigsieve.operators import encode, filters, trees  # noqa: E402
from twigsieve.operators import profiles as pf  # noqa: E402
from twigsieve.runtime import on_disk, release, table  # noqa: E402

METHODS = ("top_down", "bottom_up", "envelope_sequential", "envelope_batch")


def timed(df) -> float:
    t = time.time()
    df.write.format("noop").mode("overwrite").save()
    return round(time.time() - t, 3)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    n_profiles = int(os.environ.get("BENCH_PROFILES", "10000"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.files.maxPartitionBytes", "8m").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    q: dict[str, float] = {}
    t = time.time()
    docs = on_disk(trees.order_trees(spark, sf_dir), "bench-docs").repartition(2 * int(cpus))
    docs = on_disk(docs, "bench-docs")
    q["build_trees"] = round(time.time() - t, 3)
    n = table(spark, sf_dir, "orders").count()
    t = time.time()
    profs = on_disk(pf.workload(spark, docs, n, n_profiles), "bench-profiles")
    q["make_profiles"] = round(time.time() - t, 3)
    q["encode_documents_native"] = timed(encode.lps(docs))
    filters.match(docs.limit(100), profs.limit(10)).count()  # workers start
    for m in METHODS:
        q[m] = timed(filters.match(docs, profs, method=m))
        q[f"{m}_candidates_only"] = timed(filters.match(docs, profs, method=m, exact=False))
    # profiles that don't share their first step, as those of many schemas don't
    varied = profs.withColumn("xpath", F.regexp_replace("xpath", "^//deal//", "//"))
    for m in METHODS:
        q[f"{m}_varied"] = timed(filters.match(docs, varied, method=m))
    few = on_disk(docs.where(F.col("doc_id") < 1000), "bench-few").coalesce(1)  # a batch of 1,000, as in the published comparison
    for m in ("envelope_sequential", "envelope_batch"):
        for k in (1000, 10_000):
            q[f"{m}_1000_documents_{k}_profiles"] = timed(filters.match(few, profs.where(F.col("profile_id") < k), method=m))
    stages = {m: {r["stage"]: round(r["seconds"], 3) for r in filters.stage_seconds(docs, profs, method=m).collect()} for m in ("envelope_sequential", "envelope_batch")}
    found = filters.match(docs, profs)
    shape = found.agg(F.count("*").alias("n"), F.count_distinct("doc_id").alias("d"), F.count_distinct("profile_id").alias("p")).first()
    gain = lambda a, b: round(1 - q[a] / q[b], 3)
    out = {
        "metric": "match_seconds_envelope_sequential", "value": q["envelope_sequential"], "unit": "sec", "queries": q, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1],
        "documents": n, "profiles": n_profiles, "matches": shape["n"], "documents_matched": shape["d"], "profiles_matched": shape["p"], "core_seconds_by_stage": stages,
        "gain_bottom_up_over_top_down": gain("bottom_up", "top_down"), "gain_envelope_over_bottom_up": gain("envelope_sequential", "bottom_up"), "gain_batch_over_sequential": gain("envelope_batch", "envelope_sequential"),
        "gain_bottom_up_over_top_down_varied": gain("bottom_up_varied", "top_down_varied"), "gain_envelope_over_bottom_up_varied": gain("envelope_sequential_varied", "bottom_up_varied"),
        "gain_batch_over_sequential_1000_documents": gain("envelope_batch_1000_documents_10000_profiles", "envelope_sequential_1000_documents_10000_profiles"),
        "profile_tests_per_second": round(n * n_profiles / q["envelope_sequential"]),
    }
    release()
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
