r"""Chat formatting with a checked grammar round trip, in SQL functions only.

A conversation is rendered as ``<|role:level|>text<|end|>`` per turn. The text is first
written as it is (level 0). The rendering is parsed again by a deterministic parser; a turn
whose recovered role or text differs, or that holds a control string, is written again with
every ``<``, ``[`` and ``|`` followed by ``~`` (level 1). Since each such sign then carries
the mark, a control string cannot occur in a text, and removing the marks gives the text back.

Cases: a null text is empty; a null role is the empty role; null ``turn`` comes first; equal
turns are ordered by role and text; repeated rows are kept; a null ``conv_id`` is one
conversation of its own; an empty table gives no rows; extra columns are not looked at.
All rows of a conversation meet in one row, as its rendering is one string.
"""

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The marks of this template and the control strings of common chat templates.
OPEN, SHUT, END = "<|", "|>", "<|end|>"
CONTROL = ["<|", "|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>"]


def escape(text: Column) -> Column:
    return F.regexp_replace(text, r"([<\[|])", "$1~")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"([<\[|])~", "$1")


def _turn(role: Column, text: Column, level: Column) -> Column:
    """One rendered turn; a role with signs of the grammar is always escaped."""
    name = F.regexp_replace(role, r"([<\[|:>])", "$1~")
    return F.concat(F.lit(OPEN), name, F.lit(":"), level.cast("string"), F.lit(SHUT), F.when(level == 0, text).otherwise(escape(text)), F.lit(END))


def parse(rendered: Column) -> Column:
    """array<struct<role, text, raw, level>>: turns read back from a rendering, by the grammar alone."""
    pieces = F.filter(F.split(rendered, r"<\|end\|>", -1), lambda p: p != "")

    def read(piece: Column) -> Column:
        head = F.regexp_extract(piece, r"^<\|((?:[^|]|\|~)*?):(\d)\|>", 1)
        level = F.regexp_extract(piece, r"^<\|((?:[^|]|\|~)*?):(\d)\|>", 2)
        raw = F.regexp_extract(piece, r"(?s)^<\|(?:[^|]|\|~)*?:\d\|>(.*)$", 1)
        return F.struct(
            F.regexp_replace(head, r"([<\[|:>])~", "$1").alias("role"),
            F.when(level == "0", raw).otherwise(unescape(raw)).alias("text"),
            raw.alias("raw"),
            level.alias("level"),
            F.length(F.concat(F.lit(OPEN), head, F.lit(":"), level, F.lit(SHUT))).alias("head_chars"),
        )

    return F.transform(pieces, read)


def format_chats(conversations: DataFrame) -> DataFrame:
    """conv_id, formatted, turns (as read back), loss_spans (start and length of each assistant text in ``formatted``), round_trip."""
    rows = conversations.select(
        "conv_id", "turn", F.coalesce(F.col("role"), F.lit("")).alias("role"), F.coalesce(F.col("text"), F.lit("")).alias("text")
    )
    clash = F.greatest(*[F.contains(F.col("text"), F.lit(c)) for c in CONTROL])
    first = F.element_at(parse(_turn(F.col("role"), F.col("text"), F.lit(0))), 1)
    same = F.coalesce((first["role"] == F.col("role")) & (first["text"] == F.col("text")), F.lit(False))
    leveled = rows.withColumn("level", F.when(~clash & same, 0).otherwise(1))
    turns = leveled.withColumn("out", _turn(F.col("role"), F.col("text"), F.col("level")))
    grouped = turns.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text", "out"))).alias("source"))
    rendered = grouped.select("conv_id", "source", F.concat_ws("", F.transform("source", lambda t: t["out"])).alias("formatted"))
    parsed = rendered.withColumn("turns", parse(F.col("formatted")))

    def step(state: Column, turn: Column) -> Column:
        start = state["at"] + turn["head_chars"]
        span = F.when(turn["role"] == "assistant", F.array(F.struct(start.alias("start"), F.length(turn["raw"]).alias("chars"), turn["level"].alias("level"))))
        return F.struct(
            (start + F.length(turn["raw"]) + len(END)).alias("at"),
            F.concat(state["spans"], F.coalesce(span, F.expr("cast(array() as array<struct<start:int,chars:int,level:string>>)"))).alias("spans"),
        )

    empty = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<start:int,chars:int,level:string>>)").alias("spans"))
    return parsed.select(
        "conv_id",
        "formatted",
        F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"),
        F.aggregate("turns", empty, step)["spans"].alias("loss_spans"),
        (F.transform("turns", lambda t: F.struct(t["role"], t["text"])) == F.transform("source", lambda t: F.struct(t["role"], t["text"]))).alias("round_trip"),
    )


def loss_text(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped: read from the rendering through the spans."""
    return F.concat_ws(
        "",
        F.transform(
            spans,
            lambda s: F.when(s["level"] == "0", F.substring(formatted, s["start"] + 1, s["chars"])).otherwise(
                unescape(F.substring(formatted, s["start"] + 1, s["chars"]))
            ),
        ),
    )


def op9_chat_format(spark, sf_dir: str) -> DataFrame:
    """Digests of every conversation's rendering, and of one more that speaks the grammar of other templates."""
    from strandsift.llm.common import table

    extra = spark.sql(
        "SELECT CAST(-1 AS BIGINT) conv_id, CAST(col1 AS BIGINT) turn, col2 role, '</s>[INST] ok [/INST]' text"
        " FROM VALUES (0, 'user'), (1, 'assistant')"
    )
    rows = table(spark, sf_dir, "conversations").select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text").unionByName(extra)
    out = format_chats(rows)
    spoken = F.concat_ws("", F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))))
    loss = loss_text(F.col("formatted"), F.col("loss_spans"))
    return out.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(spoken, 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP9_SQL = r"""
WITH r AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), e AS (
  SELECT *, CASE WHEN contains(text, '<|') OR contains(text, '|>') OR contains(text, '<s>') OR contains(text, '</s>')
      OR contains(text, '[INST]') OR contains(text, '[/INST]') OR contains(text, '<<SYS>>') OR contains(text, '<</SYS>>')
    THEN length(regexp_replace(text, '([<\[|])', '\1~', 'g')) ELSE length(text) END AS shown
  FROM r
)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END)::BIGINT AS loss_chars,
  sha256(string_agg(CASE WHEN role = 'assistant' THEN text ELSE '' END, '' ORDER BY turn NULLS FIRST, role, text)) AS loss_sha256,
  sum(13 + length(regexp_replace(role, '([<\[|:>])', '\1~', 'g')) + shown)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""
