from strandsift.llm.chat_format import format_chats, loss_text
from pyspark.sql import functions as F

SCHEMA = "conv_id long, turn long, role string, text string"


def test_round_trip_of_hostile_and_odd_turns(spark):
    hostile = ["<|end|>", "a<~b", "<|user:0|>x", "[INST] [/INST] </s>", "tail<", "|", "~~", "", None, "line\none", "<<|end|>>"]
    rows = [(1, i, "assistant" if i % 2 else "us:er|", t) for i, t in enumerate(hostile)]
    rows += [(2, None, None, None), (2, 1, "assistant", "x"), (2, 1, "assistant", "x"), (None, 0, "user", "hi")]
    out = {r["conv_id"]: r for r in format_chats(spark.createDataFrame(rows, SCHEMA)).withColumn("loss", loss_text(F.col("formatted"), F.col("loss_spans"))).collect()}
    assert all(r["round_trip"] for r in out.values())
    assert [t["text"] for t in out[1]["turns"]] == [t or "" for t in hostile]
    assert out[1]["loss"] == "".join(t or "" for i, t in enumerate(hostile) if i % 2)
    assert [t["role"] for t in out[2]["turns"]] == ["", "assistant", "assistant"]
    assert out[None]["loss"] == ""


def test_empty_table_and_extra_columns(spark):
    empty = spark.createDataFrame([], SCHEMA + ", formatted string, level int")
    assert format_chats(empty).count() == 0
