"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example: all turns before it as context, then the reply,
which alone is trainable. Turns after the last reply come as one more row without a target, so that no turn is lost.
A turn is written ``<turn ROLE>TEXT</turn>`` and a line end. Backslashes in roles and texts are doubled and
the template's own strings get a single backslash after their ``<``, which doubling never makes, so plain replacements undo them.

A training example is one row, so a conversation's turns come together by its id; that is the
unit the method defines. Nothing larger is gathered. A conversation of k replies repeats its first turns in k rows.

Defined cases: null roles and texts are empty; turns sort by turn, role and text, nulls first; repeated rows
are turns of their own; a null id is a conversation; a conversation without assistant turns gives only the row
without target; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of

OPEN, CLOSE = "<turn ", "</turn>\n"


def escape(text: Column) -> Column:
    doubled = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    return F.replace(F.replace(doubled, F.lit("<turn"), F.lit("<\\turn")), F.lit("</turn"), F.lit("<\\/turn"))


def unescape(text: Column) -> Column:
    plain = F.replace(F.replace(text, F.lit("<\\/turn"), F.lit("</turn")), F.lit("<\\turn"), F.lit("<turn"))
    return F.replace(plain, F.lit("\\\\"), F.lit("\\"))


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit(">"), F.lit("<\\g"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(role, F.lit("<\\g"), F.lit(">")))


def expand(turns: DataFrame, conversation: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", target: str = "assistant") -> DataFrame:
    """One row per example: conversation, example (from 0), n_context, is_target, formatted, mask_start and mask_chars (code points, from 0)."""
    one = F.struct(F.col(turn).alias("turn"), text_of(role).alias("role"), text_of(text).alias("text"))
    held = turns.select(F.col(conversation), one.alias("t")).groupBy(conversation).agg(F.sort_array(F.collect_list("t")).alias("turns"))
    held = held.select(
        conversation,
        F.transform("turns", lambda t: F.concat(F.lit(OPEN), escape_role(t["role"]), F.lit(">"), escape(t["text"]), F.lit(CLOSE))).alias("parts"),
        F.transform("turns", lambda t: F.char_length(escape(t["text"]))).alias("text_chars"),
        F.filter(F.transform("turns", lambda t, i: F.when(t["role"] == target, i + 1)), lambda i: i.isNotNull()).alias("ends"),
    )
    rest = F.when(F.coalesce(F.try_element_at("ends", F.lit(-1)), F.lit(0)) < F.size("parts"), F.array(-F.size("parts"))).otherwise(F.array().cast("array<int>"))
    each = held.select(conversation, "parts", "text_chars", F.posexplode(F.concat("ends", rest)).alias("example", "upto"))
    size = F.abs("upto")
    each = each.select(conversation, "example", (F.col("upto") > 0).alias("is_target"), F.array_join(F.slice("parts", F.lit(1), size), "").alias("formatted"), F.element_at("text_chars", size).alias("last"), size.alias("size"))
    masked = F.when(F.col("is_target"), F.col("last")).otherwise(0)
    start = F.when(F.col("is_target"), F.char_length("formatted") - len(CLOSE) - F.col("last")).otherwise(F.char_length("formatted"))
    return each.select(conversation, "example", (F.col("size") - F.col("is_target").cast("int")).alias("n_context"), "is_target", "formatted", start.cast("int").alias("mask_start"), masked.cast("int").alias("mask_chars"))


def parse_turns(formatted: Column) -> Column:
    """array<struct<role, text>> of a formatted example."""
    parts = F.filter(F.split(formatted, CLOSE, -1), lambda p: p != "")

    def parse(part: Column) -> Column:
        cut = F.instr(part, ">")
        return F.struct(unescape_role(F.substring(part, F.lit(len(OPEN) + 1), cut - len(OPEN) - 1)).alias("role"), unescape(F.substring(part, cut + 1, F.char_length(part))).alias("text"))

    return F.transform(parts, parse)


def trainable(formatted: Column, start: Column, chars: Column) -> Column:
    """The text under the mask, unescaped."""
    return unescape(F.substring(formatted, start + 1, chars))


def read_back(examples: DataFrame, conversation: str = "conv_id") -> DataFrame:
    """Per conversation, from its examples alone: turns, trainable text and formatted size."""
    lines = examples.select(conversation, "example", "formatted", F.when(F.col("is_target"), trainable(F.col("formatted"), F.col("mask_start"), F.col("mask_chars"))).alias("loss"))
    whole = lines.groupBy(conversation).agg(
        F.max_by("formatted", "example").alias("last"),
        F.sort_array(F.collect_list(F.struct("example", "loss"))).alias("losses"),
        F.sum(F.char_length("formatted").cast("long")).alias("formatted_chars"),
        F.count("*").alias("n_examples"),
    )
    loss = F.array_join(F.transform("losses", lambda x: F.coalesce(x["loss"], F.lit(""))), "")
    whole = whole.select(conversation, "formatted_chars", "n_examples", loss.alias("loss"), parse_turns(F.col("last")).alias("turns"))
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return whole.select(
        conversation,
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(told, 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        "formatted_chars",
        "n_examples",
    )
