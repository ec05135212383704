"""Chat formatting with Spark expressions only.

The turns of a conversation are collected as structs and sorted; neighbours of one role share a
block.  A block is

    <|open|>ROLE NEWLINE text <|next|> text ... <|close|> NEWLINE

and every '<' and '&' of a role or text is written as '&l' and '&a' (a newline of a role as
'&n'), so that no mark can appear inside a text and the writing can be undone exactly.  The
output keeps, beside the formatted string, its segments with the loss flag: the loss covers
assistant texts only, each text being one segment.

Defined results: null texts and roles are empty; turns are ordered by (turn, role, text), nulls
first; repeated rows are turns of their own; rows of a null conv_id form one conversation; an
empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, NEXT, CLOSE = "<|open|>", "<|next|>", "<|close|>\n"


def escape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("&"), F.lit("&a")), F.lit("<"), F.lit("&l"))


def unescape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("&l"), F.lit("<")), F.lit("&a"), F.lit("&"))


def escape_role(c: Column) -> Column:
    return F.replace(escape(c), F.lit("\n"), F.lit("&n"))


def unescape_role(c: Column) -> Column:
    return unescape(F.replace(c, F.lit("&n"), F.lit("\n")))


def format_chats(chats: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text",
                 loss_role: str = "assistant") -> DataFrame:
    """Rows (conv_id, formatted, segments array<struct<body, loss>>): one shuffle on the conversation."""
    turns = (
        chats.select(
            F.col(conv_col).alias("conv"),
            F.struct(F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col), F.lit("")).alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("body")).alias("t"),
        )
        .groupBy("conv")
        .agg(F.array_sort(F.collect_list("t")).alias("ts"))
    )
    ts, n = F.col("ts"), F.size("ts")

    def pieces(t: Column, i: Column) -> Column:
        starts = (i == 0) | (F.get(ts, i - 1)["role"] != t["role"])
        ends = (i == n - 1) | (F.get(ts, i + 1)["role"] != t["role"])
        head = F.when(starts, F.concat(F.lit(OPEN), escape_role(t["role"]), F.lit("\n"))).otherwise(F.lit(NEXT))
        segment = lambda body, loss: F.struct(body.alias("body"), loss.alias("loss"))
        return F.array(
            segment(head, F.lit(False)),
            segment(escape(t["body"]), t["role"] == F.lit(loss_role)),
            segment(F.when(ends, F.lit(CLOSE)).otherwise(F.lit("")), F.lit(False)),
        )

    segments = turns.select("conv", F.flatten(F.transform(ts, pieces)).alias("segments"))
    return segments.select(F.col("conv").alias(conv_col), F.array_join(F.transform("segments", lambda s: s["body"]), "").alias("formatted"), "segments")


def read_turns(formatted: Column) -> Column:
    """array<struct<role, body>> parsed back from the formatted string alone."""
    blocks = F.filter(F.split(formatted, r"<\|close\|>\n", -1), lambda b: b != "")

    def turns(block: Column) -> Column:
        cut = F.instr(block, "\n")
        role = unescape_role(F.substring(block, F.lit(len(OPEN) + 1), cut - len(OPEN) - 1))
        return F.transform(F.split(F.substring(block, cut + 1, F.length(block)), r"<\|next\|>", -1), lambda x: F.struct(role.alias("role"), unescape(x).alias("body")))

    return F.flatten(F.transform(blocks, turns))


def loss_text(segments: Column) -> Column:
    """All text under the loss mask, unescaped, nothing between."""
    return F.array_join(F.transform(F.filter(segments, lambda s: s["loss"]), lambda s: unescape(s["body"])), "")


def chat_digests(formatted: DataFrame, conv_col: str = "conv_id") -> DataFrame:
    """What the written conversations read back as."""
    turns = formatted.select(F.col(conv_col).alias("conv"), "formatted", read_turns(F.col("formatted")).alias("turns"), loss_text(F.col("segments")).alias("lossy"))
    spelled = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["body"], F.lit("\n"))), "")
    return turns.select(
        F.col("conv").alias(conv_col),
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(spelled, 256).alias("turns_sha256"),
        F.length("lossy").cast("bigint").alias("loss_chars"),
        F.sha2(F.col("lossy"), 256).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
    )
