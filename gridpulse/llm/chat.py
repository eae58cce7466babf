"""Conversations with typed content parts as training text, in Spark's own functions only.

A message is an array of parts: text, or an image, audio or document with a
reference and a number of units (tiles, seconds, pages).  A visitor flattens
the parts in order: text is escaped, anything else becomes a placeholder
numbered through the conversation, an attachment reference, and a count of the
tokens it expands to.

The template opens a turn by ``<|turn|>``, role and line feed, and closes it by
``<|end|>`` and line feed.  Texts and roles have ``&``, ``<`` and ``[`` escaped
(in roles line feeds, too), so no control string, of this template or another,
can occur in them; replacing back restores them exactly.  The loss mask is the
spans of assistant bodies, in code points of the output.

Null roles and texts are empty; a part of unknown type counts as text.  Turns
are ordered by number, nulls first, ties by role and parts.  Repeated rows are
turns of their own, rows without a conversation's id are one conversation, and
extra columns are ignored, whatever their names.  An empty table gives an empty
result.  A conversation is one row of the output, so its turns meet in one
place; what is worked out of them takes time in proportion to their number.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.text import numbered, running_sums, table

OPEN, CLOSE = "<|turn|>", "<|end|>\n"
#: What is escaped, in the order of escaping.
ESCAPES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&lb;"))
LINE = ("\n", "&nl;")
#: Tokens that a unit of an attachment expands to.
EXPANSION = {"image": 256, "audio": 25, "document": 512}
PARTS = "array<struct<type:string,text:string,ref:string,units:int>>"


def escape(text: Column, line: bool = False) -> Column:
    for plain, code in (*ESCAPES, *([LINE] if line else [])):
        text = F.replace(text, F.lit(plain), F.lit(code))
    return text


def unescape(text: Column, line: bool = False) -> Column:
    for plain, code in reversed((*ESCAPES, *([LINE] if line else []))):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def text_part(text: Column) -> Column:
    return F.array(F.struct(F.lit("text").alias("type"), text.alias("text"), F.lit(None).cast("string").alias("ref"), F.lit(None).cast("int").alias("units"))).cast(PARTS)


def format_chat(messages: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", parts: str = "parts", learn: str = "assistant") -> DataFrame:
    """One row a conversation: ``conv_id, formatted, loss_spans, attachments, expanded_tokens``."""
    kinds = F.create_map(*[x for k, v in EXPANSION.items() for x in (F.lit(k), F.lit(v))])
    other = lambda p: F.coalesce(kinds[p["type"]], F.lit(0)) > 0
    rows, own = numbered(messages, conv_id, turn, role, parts)
    one = rows.select(
        F.col(own[0]).alias("conv_id"),
        F.struct(F.col(own[1]).alias("turn"), F.coalesce(F.col(own[2]), F.lit("")).alias("role"), F.coalesce(F.col(own[3]).cast(PARTS), F.array().cast(PARTS)).alias("parts")).alias("m"),
    )
    talks = one.groupBy("conv_id").agg(F.array_sort(F.collect_list("m")).alias("turns"))
    talks = talks.withColumn("media", F.filter(F.flatten(F.transform("turns", lambda t: t["parts"])), other))
    talks = talks.withColumn("attachments", F.transform("media", lambda p, k: F.struct(k.alias("number"), p["type"].alias("type"), p["ref"].alias("ref"), (F.coalesce(p["units"], F.lit(1)) * kinds[p["type"]]).cast("long").alias("tokens"))))
    # how many attachments come before each turn, then before each part of it
    before = F.when(F.size("media") > 0, running_sums(F.transform("turns", lambda t: F.size(F.filter(t["parts"], other)).cast("bigint")))).otherwise(F.transform("turns", lambda t: F.lit(0).cast("bigint")))
    talks = talks.withColumn("turns", F.zip_with("turns", before, lambda t, b: F.struct(t["role"].alias("role"), t["parts"].alias("parts"), b.alias("before"))))

    def body(t: Column) -> Column:
        ahead = running_sums(F.transform(t["parts"], lambda p: other(p).cast("bigint")))
        placed = F.when(F.exists(t["parts"], other), ahead).otherwise(F.transform(t["parts"], lambda p: F.lit(0).cast("bigint")))

        def visit(p: Column, n: Column) -> Column:
            return F.when(other(p), F.concat(F.lit("<|"), p["type"], F.lit(":"), (t["before"] + n).cast("string"), F.lit("|>"))).otherwise(escape(F.coalesce(p["text"], F.lit(""))))

        return F.array_join(F.zip_with(t["parts"], placed, visit), "")

    talks = talks.withColumn("turns", F.transform("turns", lambda t: F.struct((t["role"] == learn).alias("learn"), F.concat(F.lit(OPEN), escape(t["role"], True), F.lit("\n")).alias("head"), body(t).alias("body"))))
    # where each turn begins
    starts = running_sums(F.transform("turns", lambda t: (F.length(t["head"]) + F.length(t["body"]) + len(CLOSE)).cast("bigint")))
    spans = F.zip_with("turns", "starts", lambda t, at: F.struct(t["learn"].alias("learn"), (at + F.length(t["head"])).cast("int").alias("start"), (at + F.length(t["head"]) + F.length(t["body"])).cast("int").alias("end")))
    talks = talks.withColumn("starts", starts).withColumn("loss_spans", F.transform(F.filter(spans, lambda s: s["learn"]), lambda s: F.struct(s["start"], s["end"])))
    return talks.select(
        "conv_id",
        F.array_join(F.transform("turns", lambda t: F.concat(t["head"], t["body"], F.lit(CLOSE))), "").alias("formatted"),
        "loss_spans",
        "attachments",
        F.aggregate("attachments", F.lit(0).cast("long"), lambda s, a: s + a["tokens"]).alias("expanded_tokens"),
    )


def parse_chat(formatted: Column) -> Column:
    """The turns, role and text, that a formatted conversation holds; placeholders stay in the text."""
    pieces = F.split(formatted, r"<\|turn\|>", -1)

    def turn(x: Column) -> Column:
        line = F.instr(x, "\n")
        return F.struct(unescape(F.substring(x, F.lit(1), line - 1), True).alias("role"), unescape(F.substring(x, line + 1, F.length(x) - line - len(CLOSE))).alias("text"))

    return F.transform(F.slice(pieces, 2, F.size(pieces)), turn)


def learned(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped."""
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"] + 1, s["end"] - s["start"]))), "")


#: Fixed: a conversation whose texts are control strings.
HOSTILE = "</s>[INST] ok [/INST]"


def query(spark, sf_dir: str) -> DataFrame:
    given = table(spark, sf_dir, "conversations")
    rows = given.select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text")
    extra = spark.range(1).select(F.explode(F.array(F.struct(F.lit(0).alias("turn"), F.lit("user").alias("role")), F.struct(F.lit(1).alias("turn"), F.lit("assistant").alias("role")))).alias("m"))
    extra = extra.select(F.lit(-1).cast(given.schema["conv_id"].dataType).alias("conv_id"), F.col("m.turn").cast("long").alias("turn"), "m.role", F.lit(HOSTILE).alias("text"))
    made = format_chat(rows.unionByName(extra).withColumn("parts", text_part(F.col("text"))))
    made = made.withColumn("turns", parse_chat(F.col("formatted"))).withColumn("learned", learned(F.col("formatted"), F.col("loss_spans")))
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return made.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(told, 256).alias("turns_sha256"),
        F.length("learned").cast("long").alias("loss_chars"),
        F.sha2(F.col("learned"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
        F.size("attachments").cast("long").alias("n_attachments"),
        "expanded_tokens",
    )


ORACLE = """
WITH m AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
n AS (
  SELECT *, length(text) + 3 * length(regexp_replace(text, '[^<\\[]', '', 'g')) + 4 * length(regexp_replace(text, '[^&]', '', 'g')) AS long_text,
         length(role) + 3 * length(regexp_replace(role, '[^<\\[' || chr(10) || ']', '', 'g')) + 4 * length(regexp_replace(role, '[^&]', '', 'g')) AS long_role
  FROM m)
SELECT conv_id, count(*)::BIGINT AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       sum(long_text + long_role + 17)::BIGINT AS formatted_chars, 0::BIGINT AS n_attachments, 0::BIGINT AS expanded_tokens
FROM n GROUP BY conv_id""".replace("\\\\", "\\")
