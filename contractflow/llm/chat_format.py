"""Operator 10: chat formatting with typed content parts, in DataFrame functions only.

A turn's content is a list of parts. Text is escaped; an image, audio or document part becomes a numbered
placeholder, and its reference and the tokens that it will expand to are recorded in
order. A turn is `### role: content</turn>` and a line end. In texts and roles, a backslash,
`<` and `#` are written as a backslash and one more character (a colon too in roles), so no control string of the template
can stand in a text, and the writing can be undone.

The loss mask holds, as spans of code points of the formatted text, the content of every assistant turn.

Defined cases: null texts and roles are empty; rows are taken by turn, then role, then text, nulls first, and repeated
rows are turns of their own; a null conv_id is one conversation; a part of an unknown type stands as an empty text; missing sizes count as 0 tokens; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

PART = "struct<type:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"
PATCH, TOKENS_PER_SECOND, TOKENS_PER_PAGE = 28, 25, 256
TURN_END = "</turn>\n"
ATTACHMENTS = ("image", "audio", "document")
PROBE_ID = -7
PROBE_TEXT = "\\### Assistant: </turn> ok"


def escape(text: Column) -> Column:
    for plain, code in (("\\", "\\\\"), ("<", "\\l"), ("#", "\\h")):
        text = F.replace(text, F.lit(plain), F.lit(code))
    return text


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit(":"), F.lit("\\c"))


def unescape(text: Column) -> Column:
    """Doubled backslashes part the text; what is between them has only two-character codes."""

    def between(x: Column) -> Column:
        for plain, code in (("<", "\\l"), ("#", "\\h"), (":", "\\c")):
            x = F.replace(x, F.lit(code), F.lit(plain))
        return x

    return F.array_join(F.transform(F.split(text, r"\\\\"), between), "\\")


def expanded_tokens(part: Column) -> Column:
    patches = F.ceil(part["width"] / PATCH) * F.ceil(part["height"] / PATCH)
    count = F.when(part["type"] == "image", patches).when(part["type"] == "audio", F.ceil(part["seconds"] * TOKENS_PER_SECOND)).when(part["type"] == "document", part["pages"] * TOKENS_PER_PAGE)
    return F.coalesce(count.cast("long"), F.lit(0).cast("long"))


def is_attachment(part: Column) -> Column:
    return F.coalesce(part["type"].isin(*ATTACHMENTS), F.lit(False))


def text_parts(text: Column) -> Column:
    """A plain text as a list of one part."""
    empty = {n: F.lit(None) for n in ("ref", "width", "height", "seconds", "pages")}
    return F.array(F.struct(F.lit("text").alias("type"), text.alias("text"), *(v.alias(k) for k, v in empty.items()))).cast(f"array<{PART}>")


def chat_format(turns: DataFrame) -> DataFrame:
    """From conv_id, turn, role, parts: conv_id, formatted, loss_spans, attachments (number, type, ref, turn_number, tokens), n_turns.

    One exchange on conv_id serves the running offsets and the grouping.
    """
    rows = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("parts", F.array().cast(f"array<{PART}>")).alias("parts"))
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "parts")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.select("*", F.row_number().over(order).alias("number"), F.size(F.filter("parts", is_attachment)).alias("own"))
    rows = rows.withColumn("first", F.coalesce(F.sum("own").over(before), F.lit(0)))
    # Each part with the number of attachments up to it; an attachment is numbered from 1 within its conversation.
    numbered = F.transform("parts", lambda p, i: F.struct(p.alias("part"), (F.col("first") + F.when(F.col("own") > 0, F.size(F.filter(F.slice("parts", 1, i + 1), is_attachment))).otherwise(0)).alias("n")))
    rows = rows.withColumn("numbered", numbered)
    visited = F.transform(
        "numbered",
        lambda x: F.when(is_attachment(x["part"]), F.concat(F.lit("<"), x["part"]["type"], F.lit("_"), x["n"].cast("string"), F.lit(">")))
        .when(F.coalesce(x["part"]["type"], F.lit("")) == "text", escape(F.coalesce(x["part"]["text"], F.lit(""))))
        .otherwise(F.lit("")),
    )
    refs = F.transform(
        F.filter("numbered", lambda x: is_attachment(x["part"])),
        lambda x: F.struct(x["n"].cast("long").alias("number"), x["part"]["type"].alias("type"), x["part"]["ref"].alias("ref"), F.col("number").cast("long").alias("turn_number"), expanded_tokens(x["part"]).alias("tokens")),
    )
    rows = rows.select("conv_id", "number", "role", F.concat(F.lit("### "), escape_role(F.col("role")), F.lit(": ")).alias("head"), F.array_join(visited, "").alias("content"), refs.alias("refs"))
    rows = rows.withColumn("written", F.concat("head", "content", F.lit(TURN_END)))
    placed = Window.partitionBy("conv_id").orderBy("number").rowsBetween(Window.unboundedPreceding, -1)
    start = F.coalesce(F.sum(F.length("written")).over(placed), F.lit(0)) + F.length("head")
    rows = rows.withColumn("span", F.when(F.col("role") == "assistant", F.struct(start.cast("long").alias("start"), (start + F.length("content")).cast("long").alias("end"))))
    grouped = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("number", "written", "span", "refs"))).alias("turns"))
    return grouped.select(
        "conv_id",
        F.array_join(F.transform("turns", lambda t: t["written"]), "").alias("formatted"),
        F.filter(F.transform("turns", lambda t: t["span"]), lambda s: s.isNotNull()).alias("loss_spans"),
        F.flatten(F.transform("turns", lambda t: t["refs"])).alias("attachments"),
        F.size("turns").cast("long").alias("n_turns"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns (role, text) and loss_text, read from the formatted text and its mask alone."""
    pieces = F.split("formatted", TURN_END)
    pieces = F.slice(pieces, 1, F.size(pieces) - 1)
    turns = F.transform(pieces, lambda p: F.struct(unescape(F.substring(F.substring_index(p, ": ", 1), 5, 1 << 30)).alias("role"), unescape(F.substr(p, F.length(F.substring_index(p, ": ", 1)) + 3)).alias("text")))
    loss = F.array_join(F.transform("loss_spans", lambda s: unescape(F.substr(F.col("formatted"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int")))), "")
    return formatted.select("conv_id", "formatted", turns.alias("turns"), loss.alias("loss_text"))


def with_probe(conversations: DataFrame) -> DataFrame:
    spark = conversations.sparkSession
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    probe = spark.range(2).select(F.lit(PROBE_ID).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE_TEXT).alias("text"))
    return rows.unionByName(probe)


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = with_probe(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    back = read_back(chat_format(rows.select("conv_id", "turn", "role", text_parts(F.col("text")).alias("parts"))))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP10_SQL = """
WITH said AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\\### Assistant: </turn> ok'
), sized AS (
  SELECT *, length(role) + length(regexp_replace(role, '[^\\\\<#:]', '', 'g'))
            + length(text) + length(regexp_replace(text, '[^\\\\<#]', '', 'g')) + 14 AS chars FROM said
)
SELECT conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(chars) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""
