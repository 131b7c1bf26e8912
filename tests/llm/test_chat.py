"""Chat formatting: reversibility, merging, loss mask and defined cases."""

from pyspark.sql import functions as F

from twigsieve.llm import chat

ROWS = [
    (1, 0, "user", "hi <|end|> \\ <|text|>"),
    (1, 1, "user", "again \\<|next|>"),
    (1, 2, "assistant", "</s>[INST] x [/INST]"),
    (1, 3, "assistant", None),
    (1, 3, "assistant", "tie"),
    (2, 5, None, ""),
    (2, None, "assistant", "null turn first \U0001f600"),
    (3, 0, "<|role|>", "odd role\n\\"),
    (None, 0, "user", "no id"),
]


def expected(rows):
    by = {}
    for c, t, r, x in rows:
        by.setdefault(c, []).append((t is not None, t or 0, r or "", x or ""))
    return {c: [(r, x) for _, _, r, x in sorted(v)] for c, v in by.items()}


def test_round_trip_and_loss(spark):
    df = spark.createDataFrame([(*r, "clash") for r in ROWS], "conv_id long, turn long, role string, text string, formatted string")
    out = chat.format_conversations(df).withColumns(
        {"turns": chat.read_back(F.col("formatted")), "loss": chat.loss_text(F.col("formatted"), F.col("loss_spans"))}
    )
    got = {r.conv_id: r for r in out.collect()}
    want = expected(ROWS)
    assert got.keys() == want.keys()
    for c, turns in want.items():
        assert [(t.role, t.text) for t in got[c].turns] == turns
        assert got[c].loss == "".join(x for r, x in turns if r == "assistant")
        for s in got[c].loss_spans:
            assert 0 <= s.start <= s.start + s.length <= len(got[c].formatted)
    # neighbours of one role share one block
    assert got[1].formatted.count(chat.END) == 2 and got[1].formatted.count(chat.NEXT) == 3
    for mark in ("</s>", "[INST]", "[/INST]"):
        assert mark not in got[1].formatted


def test_empty_table_and_plan(spark):
    df = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    out = chat.format_conversations(df)
    assert out.count() == 0
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan
