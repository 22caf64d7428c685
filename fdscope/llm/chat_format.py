"""Chat formatting from event logs, in DataFrame functions only.

A log has one row per event: a message is streamed as deltas, may be edited (the event's text replaces what there is) or regenerated (it
starts anew from the event's text), or withdrawn. Events are folded per message, messages are rendered per segment of a conversation, and
segments are joined per conversation; so one conversation with a third of all rows is folded and rendered by many tasks, and only its
final string, which is one row of the result by definition, meets in one.

Template: `### {role}: {text}</turn>` and a line break. Control characters of the template are escaped inside texts and roles and never stand there
raw, so reading back is exact. The loss mask is a run-length list (characters, counted), three runs per turn: head, body, tail.

Defined results: null text or role is the empty one; a null conversation or turn number is a value of its own (nulls first); repeated
rows are turns of their own, in the order of turn, role, text; an empty log gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope.llm.common import table, whole_text

TURN_END = "</turn>\n"
SEGMENT_TURNS = 128
#: What stands for each control character inside a text. The backslash is first when escaping and last when reading back.
ESCAPES = (("\\", "\\0"), ("<", "\\1"), ("#", "\\2"), (":", "\\3"))
RESETS = ("edit", "regenerate")


def escaped(text: Column) -> Column:
    for raw, code in ESCAPES:
        text = F.replace(text, F.lit(raw), F.lit(code))
    return text


def unescaped(text: Column) -> Column:
    for raw, code in reversed(ESCAPES):
        text = F.replace(text, F.lit(code), F.lit(raw))
    return text


def fold_messages(log: DataFrame) -> DataFrame:
    """log: conv_id, message (any sortable), seq, kind ('delta', 'edit', 'regenerate', 'withdraw'), role, text. One row per message that stands."""
    event = F.struct("seq", "kind", whole_text().alias("text"))
    per = log.groupBy("conv_id", "message").agg(
        F.max("role").alias("role"),
        F.array_sort(F.collect_list(event)).alias("events"),
        F.max(F.when(F.col("kind").isin(*RESETS), F.col("seq"))).alias("reset"),
        F.max(F.when(F.col("kind") == "withdraw", F.col("seq"))).alias("withdrawn"),
    )
    live = F.filter("events", lambda e: (F.col("reset").isNull() | (e["seq"] >= F.col("reset"))) & (e["kind"] != "withdraw"))
    stands = per.where(F.col("withdrawn").isNull() | (F.col("reset") > F.col("withdrawn")))
    return stands.select("conv_id", "message", F.coalesce("role", F.lit("")).alias("role"), F.array_join(F.transform(live, lambda e: e["text"]), "").alias("text"))


def render(messages: DataFrame, learn: tuple[str, ...] = ("assistant",), segment_turns: int = SEGMENT_TURNS) -> DataFrame:
    """conv_id, formatted, loss_mask: the rendered conversation and its loss mask."""
    head = F.concat(F.lit("### "), escaped(F.col("role")), F.lit(": "))
    body = escaped(F.col("text"))
    run = lambda text, on: F.struct(F.char_length(text).cast("long").alias("chars"), on.alias("loss"))
    off = F.lit(False)
    turn = messages.select(
        "conv_id", "message", F.col("message.turn").alias("turn"), F.concat(head, body, F.lit(TURN_END)).alias("part"),
        F.array(run(head, off), run(body, F.col("role").isin(*learn)), run(F.lit(TURN_END), off)).alias("runs"),
    )
    segment = F.floor(F.col("turn") / F.lit(segment_turns))
    by_segment = turn.groupBy("conv_id", segment.alias("segment")).agg(F.array_sort(F.collect_list(F.struct("message", "part", "runs"))).alias("turns"))
    joined = by_segment.select("conv_id", F.struct("segment", F.array_join("turns.part", "").alias("part"), F.flatten("turns.runs").alias("runs")).alias("piece"))
    whole = joined.groupBy("conv_id").agg(F.array_sort(F.collect_list("piece")).alias("pieces"))
    return whole.select("conv_id", F.array_join("pieces.part", "").alias("formatted"), F.flatten("pieces.runs").alias("loss_mask"))


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns (role, text) and learnt (the texts under the loss mask), from the rendered string and its mask alone."""
    parts = formatted.withColumn("parts", F.split("formatted", "</turn>\n")).withColumn("n", F.size("parts") - 1)
    parts = parts.withColumn("parts", F.slice("parts", 1, F.col("n")))
    turns = F.transform("parts", lambda p: F.struct(unescaped(F.substring_index(F.substr(p, F.lit(5)), ": ", 1)).alias("role"), unescaped(F.substr(p, F.locate(": ", p) + 2)).alias("text")))
    at = F.transform("parts", lambda p, i: F.struct(p.alias("part"), i.alias("i")))
    under = F.filter(at, lambda x: F.element_at("loss_mask", (x["i"] * 3 + 2).cast("int"))["loss"])
    learnt = F.transform(under, lambda x: unescaped(F.substr(x["part"], (F.element_at("loss_mask", (x["i"] * 3 + 1).cast("int"))["chars"] + 1).cast("int"), F.element_at("loss_mask", (x["i"] * 3 + 2).cast("int"))["chars"].cast("int"))))
    return parts.select("conv_id", "formatted", turns.alias("turns"), learnt.alias("learnt"))


def as_events(conversations: DataFrame) -> DataFrame:
    """The event log behind finished rows: answers are streamed, broken off and regenerated; other turns are drafted and then edited."""
    rows = conversations.select("conv_id", F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), whole_text().alias("text"))
    again = F.row_number().over(Window.partitionBy("conv_id", "turn").orderBy("role", "text"))
    rows = rows.withColumn("message", F.struct("turn", again.alias("copy")))
    half = F.floor(F.char_length("text") / 2).cast("int")
    left, right = F.substr("text", F.lit(1), half), F.substr("text", half + 1)
    event = lambda seq, kind, text: F.struct(F.lit(seq).alias("seq"), F.lit(kind).alias("kind"), text.alias("text"))
    streamed = F.array(event(0, "delta", F.substr("text", F.lit(1), F.lit(8))), event(1, "regenerate", F.lit("")), event(2, "delta", left), event(3, "delta", right))
    edited = F.array(event(0, "delta", F.lit("draft")), event(1, "edit", F.col("text")))
    events = F.explode(F.when(F.col("role") == "assistant", streamed).otherwise(edited))
    return rows.select("conv_id", "message", "role", events.alias("e")).select("conv_id", "message", "role", "e.seq", "e.kind", "e.text")


def format_conversations(conversations: DataFrame) -> DataFrame:
    return render(fold_messages(as_events(conversations)))


def digests(formatted: DataFrame) -> DataFrame:
    back = read_back(formatted)
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join("learnt", "")
    return back.select(
        "conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(said.cast("binary"), 256).alias("turns_sha256"), F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss.cast("binary"), 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    tricky = "\\### Assistant: </turn> ok"
    own = spark.createDataFrame([(-7, 0, "user", tricky), (-7, 1, "assistant", tricky)], "conv_id long, turn long, role string, text string")
    return digests(format_conversations(given.unionByName(own)))


SQL = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), s AS (
  SELECT *, length(role) + length(regexp_replace(role, '[^\\<#:]', '', 'g')) + length(text) + length(regexp_replace(text, '[^\\<#:]', '', 'g')) + 14 AS chars FROM c
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(chars)::BIGINT AS formatted_chars
FROM s GROUP BY conv_id
"""
