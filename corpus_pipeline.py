"""The corpus pipeline: language ID, near-duplicates, decontamination, secret scan, BPE encoding.

Every stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; all but the last return the
columns of documents. run() writes each stage's result to the shared folder and reads it again.

Defined cases, for all stages: an empty table gives no rows; repeated rows, repeated ids and null ids are rows of their
own throughout; further columns of docs stay, also those named like an operator's results (the stages give docs'
columns as they came); very long texts are read whole. Each stage says what it does with null and empty texts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigsieve.llm import bpe, decontam, langid, near_dup, secrets
from twigsieve.llm.queries import tokenizer_json
from twigsieve.runtime import release, scratch_path, table, written


def apart(docs: DataFrame, names: set[str], stage: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """stage(docs) with docs' own columns of these names out of the way, and docs' columns of the result."""
    away = {c: f"own {c}" for c in docs.columns if c.lower() in names}
    return stage(docs.withColumnsRenamed(away)).withColumnsRenamed({v: k for k, v in away.items()}).select(*docs.columns)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can't be told go: no letter, so null and empty texts, too, or a calibrated score under
    the threshold."""
    def stage(rows: DataFrame) -> DataFrame:
        own = rows.columns
        return langid.predict(rows, langid.fit(rows)).where(~F.col("rejected")).select(*[f"`{c}`" for c in own])

    return apart(docs, {"lang_pred", "score", "rejected"}, stage)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays, the one with the smallest id: all rows of that id and text. Other
    texts under the same id, or under a null id, are documents of their own. Null and empty texts are no copies of
    anything and stay."""
    return apart(docs, {"gone_id", "gone_text"}, near_dup.firsts)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item within the edit bound go. Null and empty texts hold none and stay."""
    items = table(spark, sf_dir, "benchmark")
    return apart(docs, {"leaks"}, lambda rows: decontam.find_leaks(rows, items).where(F.size("leaks") == 0).drop("leaks"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in the text; n_chars follows where something was. Null and empty texts stay as they are."""
    def stage(rows: DataFrame) -> DataFrame:
        n_chars = F.when(F.size("secrets") > 0, F.length("redacted").cast("long")).otherwise(F.col("n_chars"))
        return secrets.scan(rows).withColumns({"text": F.col("redacted"), "n_chars": n_chars}).drop("n_candidates", "secrets", "redacted")

    return apart(docs, {"n_candidates", "secrets", "redacted", "found"}, stage)


def bpe_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of what is left; a null text is as empty."""
    return bpe.encode_documents(docs, tokenizer_json())


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secret_scan", secret_scan),
    ("bpe_encoding", bpe_encoding),
]

#: Not given: stages 1 to 3 and 5 can't be said in SQL; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path, before = scratch_path(spark, f"pipeline-{name}"), written()
        stage(spark, docs, sf_dir).write.parquet(path)
        release(before)
        docs = spark.read.parquet(path)
    return docs
