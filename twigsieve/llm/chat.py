"""Chat formatting with Spark expressions only.

A conversation's turns go in order of (turn, role, text); each becomes a piece of text, which opens a block where its
role differs from the one before, closes it where the one after differs, and whose place is the running length of the
pieces before it. Pieces are collected as structs, sorted by place and concatenated, so adjacent turns of one role are
one block, and the work is linear in the turns. Layout of one block:

    <|role|>ROLE<|text|>TEXT<|next|>TEXT<|end|>

ROLE and TEXT are escaped: a backslash doubles, and a backslash is put inside each control string (``<|``, ``<s>``,
``</s>``, ``[INST]``, ``[/INST]``, ``<<SYS>>``, ``<</SYS>>``), so none survives in a text and unescaping is exact.

Defined cases: null text or role is the empty string; a null turn sorts first; equal turns order by role then text,
repeated rows all stay; rows with a null conv_id form one conversation; an empty table gives no rows; columns other
than conv_id, turn, role and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

ROLE, TEXT, NEXT, END = "<|role|>", "<|text|>", "<|next|>", "<|end|>"
LOSS_ROLE = "assistant"


def escape(c: Column) -> Column:
    c = F.regexp_replace(c, r"\\", r"\\\\")
    return F.regexp_replace(c, r"<(?=\||/?s>|</?SYS>>)|\[(?=/?INST\])", r"$0\\")


def unescape(c: Column) -> Column:
    return F.regexp_replace(c, r"(?s)\\(.)", "$1")


def format_conversations(turns: DataFrame, conv_col: str = "conv_id", loss_role: str = LOSS_ROLE) -> DataFrame:
    """One row per conversation: conv_id, formatted, loss_spans array<struct<start,length>> in code points from 0."""
    rows = turns.select(F.col(conv_col).alias("conv_id"), "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    marked = rows.withColumns({"opens": ~F.col("role").eqNullSafe(F.lag("role").over(w)), "closes": ~F.col("role").eqNullSafe(F.lead("role").over(w))})
    cut = marked.select(
        "conv_id", "turn", "role", "text", F.when(F.col("opens"), F.concat(F.lit(ROLE), escape(F.col("role")), F.lit(TEXT))).otherwise(F.lit(NEXT)).alias("head"),
        escape(F.col("text")).alias("body"), F.when(F.col("closes"), F.lit(END)).otherwise(F.lit("")).alias("tail"),
    )
    size = (F.length("head") + F.length("body") + F.length("tail")).cast("long")
    placed = cut.withColumn("at", F.sum(size).over(w.rowsBetween(W.unboundedPreceding, 0)) - size)
    piece = F.struct("at", F.concat("head", "body", "tail").alias("s"), (F.col("at") + F.length("head")).alias("start"), F.length("body").cast("long").alias("length"), (F.col("role") == loss_role).alias("loss"))
    whole = placed.groupBy("conv_id").agg(F.sort_array(F.collect_list(piece)).alias("pieces"))
    spans = F.transform(F.filter("pieces", lambda p: p["loss"]), lambda p: F.struct(p["start"].alias("start"), p["length"].alias("length")))
    return whole.select("conv_id", F.array_join(F.transform("pieces", lambda p: p["s"]), "").alias("formatted"), spans.alias("loss_spans"))


def read_back(formatted: Column) -> Column:
    """array<struct<role, text>>, one per original turn, from the formatted string alone."""
    blocks = F.filter(F.split(formatted, r"<\|end\|>"), lambda b: b != "")

    def of(b: Column) -> Column:
        halves = F.split(b, r"<\|text\|>")
        role = unescape(F.regexp_replace(halves[0], r"^<\|role\|>", ""))
        return F.transform(F.split(halves[1], r"<\|next\|>"), lambda x: F.struct(role.alias("role"), unescape(x).alias("text")))

    return F.flatten(F.transform(blocks, of))


def loss_text(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped, nothing between."""
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"].cast("int") + 1, s["length"].cast("int")))), "")
