r"""Operator 8: chat formatting with typed content parts.

A turn is a role and a list of parts ``struct<kind, text, ref, units>``. A visitor turns each part into
template text: ``text`` parts are escaped; ``image``, ``audio`` and ``document`` parts become numbered
placeholders, in order over the whole conversation, whose reference and expanded token count are
recorded. Loss falls on the content of assistant turns.

Template of a turn: ``<|turn|>ROLE<|body|>CONTENT<|close|>``. Inside roles and texts a backslash is
doubled and ``<|`` becomes ``<\|``, so that no text can spell a control string and one pass over
``\x`` pairs restores it.

Defined results: null text and null role are empty; parts of an unknown kind are recorded as
attachments with no tokens; a null part list is an empty turn; equal turn numbers are ordered by role,
then content; an empty table gives no row; a null conv_id is a conversation of its own; columns that are not named are ignored.

All of it is DataFrame functions. A conversation ends as one string, so one conversation must fit
in a row: this is the contract's own bound, not one of the plan.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm.common import read

OPEN, BODY, CLOSE = "<|turn|>", "<|body|>", "<|close|>"
PART = "struct<kind:string,text:string,ref:string,units:double>"
#: Tokens that one unit of an attachment expands to: an image tile, a second of sound, a page.
UNIT_TOKENS = {"image": 256, "audio": 25, "document": 800}


def escape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(c: Column) -> Column:
    return F.when(F.contains(c, F.lit("\\")), F.regexp_replace(c, r"(?s)\\(.)", "$1")).otherwise(c)


def text_parts(df: DataFrame, text_col: str = "text") -> DataFrame:
    """Plain rows as rows with one text part."""
    part = F.struct(
        F.lit("text").alias("kind"),
        F.coalesce(F.col(text_col), F.lit("")).alias("text"),
        F.lit(None).cast("string").alias("ref"),
        F.lit(None).cast("double").alias("units"),
    )
    return df.withColumn("parts", F.array(part))


def _tokens(part: Column, unit_tokens: dict[str, int]) -> Column:
    rate = F.lit(0)
    for kind, n in unit_tokens.items():
        rate = F.when(part["kind"] == kind, n).otherwise(rate)
    return F.ceil(F.coalesce(part["units"], F.lit(1.0)) * rate).cast("long")


def format_chat(
    rows: DataFrame, conv_col: str = "conv_id", unit_tokens: dict[str, int] | None = None, loss_role: str = "assistant"
) -> DataFrame:
    """One row per conversation.

    Columns: conv_id, n_turns, formatted, turn_chars (length of each formatted turn), loss_spans
    (turn, start in that turn, length; code points), attachments (ordinal, turn, kind, ref, tokens),
    expanded_tokens.
    """
    rates = unit_tokens or UNIT_TOKENS
    empty = F.array().cast(f"array<{PART}>")
    turns = F.array_sort(
        F.collect_list(
            F.struct(
                F.col("turn"),
                F.coalesce("role", F.lit("")).alias("role"),
                F.coalesce("parts", empty).alias("parts"),
            )
        )
    )
    conv = rows.select(F.col(conv_col).alias("conv_id"), "turn", "role", "parts").groupBy("conv_id").agg(turns.alias("t"))
    is_text = lambda p: F.coalesce(p["kind"], F.lit("text")) == "text"
    # Attachments before each turn, for ordinals that run over the conversation.
    held = F.transform("t", lambda t: F.size(F.filter(t["parts"], lambda p: ~is_text(p))))
    flat = F.filter(
        F.flatten(
            F.transform("t", lambda t, i: F.transform(t["parts"], lambda p, j: F.struct(i.alias("turn"), j.alias("j"), p.alias("p"))))
        ),
        lambda x: ~is_text(x["p"]),
    )
    marks = F.transform(
        "flat",
        lambda x, n: F.struct(
            (n + 1).alias("ordinal"), x["turn"].alias("turn"), x["p"]["kind"].alias("kind"), x["p"]["ref"].alias("ref"),
            _tokens(x["p"], rates).alias("tokens"),
        ),
    )
    conv = conv.select("conv_id", "t", held.alias("held"), flat.alias("flat")).withColumn("attachments", marks)
    # First ordinal of each turn; without attachments no running sum is needed.
    starts = F.when(F.size("flat") == 0, F.transform("held", lambda h: F.lit(0))).otherwise(
        F.transform("t", lambda t, i: F.size(F.filter("flat", lambda x: x["turn"] < i)))
    )
    conv = conv.withColumn("starts", starts)

    def content(t: Column, i: Column) -> Column:
        before = lambda j: F.size(F.filter(F.slice(t["parts"], 1, j), lambda p: ~is_text(p)))
        return F.array_join(
            F.transform(
                t["parts"],
                lambda p, j: F.when(is_text(p), escape(F.coalesce(p["text"], F.lit("")))).otherwise(
                    F.concat(
                        F.lit("<|"), escape(p["kind"]), F.lit(":"),
                        (F.col("starts")[i] + before(j) + 1).cast("string"), F.lit("|>"),
                    )
                ),
            ),
            "",
        )

    pieces = F.transform(
        "t",
        lambda t, i: F.struct(
            t["role"].alias("role"),
            F.concat(F.lit(OPEN), escape(t["role"]), F.lit(BODY)).alias("head"),
            content(t, i).alias("body"),
        ),
    )
    conv = conv.select("conv_id", "attachments", pieces.alias("pieces"))
    spans = F.filter(
        F.transform(
            "pieces",
            lambda p, i: F.when(
                p["role"] == loss_role,
                F.struct(i.alias("turn"), F.char_length(p["head"]).alias("start"), F.char_length(p["body"]).alias("length")),
            ),
        ),
        lambda s: s.isNotNull(),
    )
    turn_text = F.transform("pieces", lambda p: F.concat(p["head"], p["body"], F.lit(CLOSE)))
    return conv.select(
        "conv_id",
        F.size("pieces").cast("long").alias("n_turns"),
        F.array_join(turn_text, "").alias("formatted"),
        F.transform(turn_text, lambda x: F.char_length(x)).alias("turn_chars"),
        spans.alias("loss_spans"),
        "attachments",
        F.aggregate("attachments", F.lit(0).cast("long"), lambda a, x: a + x["tokens"]).alias("expanded_tokens"),
    )


def read_back(chats: DataFrame) -> DataFrame:
    """Turns and masked texts, parsed from ``formatted`` and ``loss_spans`` alone.

    Columns: conv_id, turns (role, text; text as the escaped content restored), loss_texts, formatted_chars.
    """
    pieces = F.filter(F.split("formatted", r"<\|close\|>", -1), lambda p: p != "")
    parsed = F.transform(
        "pieces",
        lambda p: F.struct(
            unescape(F.substring_index(F.substring(p, len(OPEN) + 1, 1 << 30), BODY, 1)).alias("role"),
            unescape(F.split(p, r"<\|body\|>", 2)[1]).alias("text"),
        ),
    )
    masked = F.transform(
        "loss_spans", lambda s: unescape(F.substring(F.col("pieces")[s["turn"]], s["start"] + 1, s["length"]))
    )
    return chats.withColumn("pieces", pieces).select(
        "conv_id",
        parsed.alias("turns"),
        masked.alias("loss_texts"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = read(spark, sf_dir, "conversations").select(
        F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text"
    )
    probe = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"),
        F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"),
        F.lit("</s>[INST] ok [/INST]").alias("text"),
    )
    back = read_back(format_chat(text_parts(given.unionByName(probe))))
    loss = F.array_join("loss_texts", "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(
            F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "").cast("binary"),
            256,
        ).alias("turns_sha256"),
        F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss.cast("binary"), 256).alias("loss_sha256"),
        "formatted_chars",
    )


OP8_SQL = r"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), esc AS (
  SELECT *, length(replace(replace(role, '\', '\\'), '<|', '<\|'))
    + length(replace(replace(text, '\', '\\'), '<|', '<\|')) + 25 AS n FROM rows
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(n) AS BIGINT) AS formatted_chars
FROM esc GROUP BY conv_id
"""
