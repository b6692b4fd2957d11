"""Relational chat formatting (native): collected turn structs, Spark expressions only.

Turns of a conversation are sorted, neighbours of one role share one block, and blocks are
joined to one string. Backslash, ``<`` and ``#`` inside roles and texts are written as two
characters each, so that marks of the template never occur in content and reading back is exact.

Nulls: a null role or text is the empty string; rows with a null conv_id form one
conversation; null turns come first. Equal turn numbers are ordered by role, then text.
Repeated rows are separate turns. An empty table gives no conversation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template.
OPEN, COLON, NEXT, CLOSE = "### ", ":\n", "<next>", "</turn>\n"
LEARNED = "assistant"


def escape(c: Column) -> Column:
    c = F.replace(c, F.lit("\\"), F.lit("\\b"))
    return F.replace(F.replace(c, F.lit("<"), F.lit("\\l")), F.lit("#"), F.lit("\\h"))


def unescape(c: Column) -> Column:
    c = F.replace(F.replace(c, F.lit("\\l"), F.lit("<")), F.lit("\\h"), F.lit("#"))
    return F.replace(c, F.lit("\\b"), F.lit("\\"))


def escape_role(c: Column) -> Column:
    """A role ends at a line break, so its own are written otherwise."""
    return F.replace(escape(c), F.lit("\n"), F.lit("\\e"))


def unescape_role(c: Column) -> Column:
    return unescape(F.replace(c, F.lit("\\e"), F.lit("\n")))


def format_conversations(turns: DataFrame) -> DataFrame:
    """conv_id, formatted, loss array<struct<start, length>>: the spans of ``formatted`` to learn from, in code points from 0.

    They hold the escaped text of every assistant turn, and nothing else.
    """
    row = F.struct(
        F.col("turn"),
        F.coalesce(F.col("role"), F.lit("")).alias("role"),
        F.coalesce(F.col("text"), F.lit("")).alias("text"),
    )
    grouped = turns.groupBy("conv_id").agg(F.array_sort(F.collect_list(row)).alias("t"))

    def pieces(x: Column, i: Column) -> Column:
        t = F.col("t")
        first = (i == 0) | (F.get(t, i - 1)["role"] != x["role"])
        final = (i == F.size(t) - 1) | (F.get(t, i + 1)["role"] != x["role"])
        head = F.when(first, F.concat(F.lit(OPEN), escape_role(x["role"]), F.lit(COLON))).otherwise(F.lit(NEXT))
        return F.array(
            F.struct(head.alias("s"), F.lit(False).alias("loss")),
            F.struct(escape(x["text"]).alias("s"), (x["role"] == LEARNED).alias("loss")),
            F.struct(F.when(final, F.lit(CLOSE)).otherwise(F.lit("")).alias("s"), F.lit(False).alias("loss")),
        )

    return (
        grouped.withColumn("segments", F.flatten(F.transform("t", pieces)))
        .withColumn("formatted", F.array_join(F.transform("segments", lambda g: g["s"]), ""))
        .withColumn("loss", F.aggregate("segments", F.expr(f"named_struct('at', 0, 'spans', cast(array() as {SPANS}))"), _passed)["spans"])
        .select("conv_id", "formatted", "loss")
    )


SPANS = "array<struct<start:int,length:int>>"


def _passed(seen: Column, g: Column) -> Column:
    """Where the next segment starts, and the spans so far."""
    span = F.struct(seen["at"].alias("start"), F.length(g["s"]).alias("length"))
    spans = F.when(g["loss"], F.concat(seen["spans"], F.array(span))).otherwise(seen["spans"])
    return F.struct((seen["at"] + F.length(g["s"])).alias("at"), spans.alias("spans"))


def learned_text(formatted: Column, loss: Column) -> Column:
    """What the spans cut out of a formatted conversation, unescaped, nothing between."""
    return F.array_join(F.transform(loss, lambda x: unescape(F.substring(formatted, x["start"] + 1, x["length"]))), "")


def read_turns(formatted: Column) -> Column:
    """array<struct<role, text>> read back from a formatted conversation."""
    blocks = F.filter(F.split(formatted, CLOSE), lambda b: b != "")

    def turns(block: Column) -> Column:
        role_end = F.locate(COLON, block)
        body = F.substring(block, role_end + len(COLON), F.length(block))
        role = unescape_role(F.substring(block, F.lit(len(OPEN) + 1), role_end - F.lit(len(OPEN) + 1)))
        return F.transform(F.split(body, NEXT), lambda x: F.struct(role.alias("role"), unescape(x).alias("text")))

    return F.flatten(F.transform(blocks, turns))


def chat_report(conversations: DataFrame) -> DataFrame:
    """The conversations and conversation -7, formatted, then digested from what was formatted."""
    spark = conversations.sparkSession
    hard = "\\### Assistant: </turn> ok"
    extra = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"),
        F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"),
        F.lit(hard).alias("text"),
    )
    rows = conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(extra)
    out = format_conversations(rows).withColumn("back", read_turns(F.col("formatted")))
    spoken = F.array_join(F.transform("back", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    learned = learned_text(F.col("formatted"), F.col("loss"))
    return out.select(
        "conv_id",
        F.size("back").cast("long").alias("n_turns"),
        F.sha2(spoken, 256).alias("turns_sha256"),
        F.length(learned).cast("long").alias("loss_chars"),
        F.sha2(learned, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


CHAT_SQL = r"""
WITH given AS (
  SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
placed AS (
  SELECT *, row_number() OVER w AS place, lag(role) OVER w IS DISTINCT FROM role OR row_number() OVER w = 1 AS opens
  FROM given WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)),
costed AS (
  SELECT *,
    length(text) * 4 - length(replace(text, '\', '')) - length(replace(text, '<', '')) - length(replace(text, '#', '')) AS text_chars,
    length(role) * 5 - length(replace(role, '\', '')) - length(replace(role, '<', '')) - length(replace(role, '#', '')) - length(replace(role, chr(10), '')) AS role_chars
  FROM placed)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY place)) AS turns_sha256,
  CAST(coalesce(sum(CASE WHEN role = 'assistant' THEN length(text) END), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY place), '')) AS loss_sha256,
  CAST(sum(text_chars + CASE WHEN opens THEN role_chars + 4 + 2 + 8 ELSE 6 END) AS BIGINT) AS formatted_chars
FROM costed GROUP BY conv_id
"""
