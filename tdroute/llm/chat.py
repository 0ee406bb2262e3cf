"""Chat formatting: each assistant turn becomes an example with all earlier turns as context (native).

A turn is written ``<|turn|>role<|text|>text<|end|>``; the target of an example is the reply's text and its end mark, and
only the reply's text is trainable. A control string inside a role or a text gets a backslash after its first character,
one more if there are some already, so formatted texts hold marks of the template only and unescaping restores them. Turns
after the last reply (or of a conversation without one) come as one example without a target, so that the output holds the
whole conversation.

Nulls: null text or role is empty; rows with a null conv_id form one conversation. Ties of turn are ordered by role and
text; repeated rows are turns of their own; a null turn comes first. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Strings that a text may not bring in unescaped.
CONTROL = r"([<\[])(\\*)(\|turn\|>|\|text\|>|\|end\|>|s>|/s>|INST\]|/INST\])"
ESCAPED = r"([<\[])\\(\\*)(\|turn\|>|\|text\|>|\|end\|>|s>|/s>|INST\]|/INST\])"
TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"


def escape(c):
    return F.regexp_replace(c, CONTROL, r"$1\\$2$3")


def unescape(c):
    return F.regexp_replace(c, ESCAPED, r"$1$2$3")


def examples(conversations: DataFrame) -> DataFrame:
    """conv_id, example, prompt, target (null: none), loss_from, loss_to (code points of prompt + target)."""
    empty = F.lit("")
    turns = conversations.select(
        "conv_id",
        F.struct(
            F.col("turn").alias("turn"),
            F.coalesce(F.col("role").cast("string"), empty).alias("role"),
            F.coalesce(F.col("text").cast("string"), empty).alias("text"),
        ).alias("t"),
    )
    whole = turns.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("ts"))
    whole = whole.select(
        "conv_id",
        F.transform("ts", lambda t: t["role"]).alias("roles"),
        F.transform("ts", lambda t: F.concat(F.lit(TURN), escape(t["role"]), F.lit(TEXT))).alias("heads"),
        F.transform("ts", lambda t: F.concat(escape(t["text"]), F.lit(END))).alias("bodies"),
    )
    at = whole.select(
        "*", F.explode(F.expr("concat(filter(sequence(0, size(roles) - 1), i -> roles[i] = 'assistant'), array(size(roles)))")).alias("i")
    ).where("i < size(roles) OR element_at(roles, -1) <> 'assistant'")
    before = F.expr("array_join(transform(sequence(0, i - 1), j -> concat(heads[j], bodies[j])), '')")
    before = F.when(F.col("i") > 0, before).otherwise(empty)
    reply = F.col("i") < F.size("roles")
    out = at.select(
        "conv_id",
        F.col("i").alias("example"),
        F.when(reply, F.concat(before, F.get("heads", "i"))).otherwise(before).alias("prompt"),
        F.when(reply, F.get("bodies", "i")).alias("target"),
    )
    start = F.char_length("prompt")
    return out.withColumn("loss_from", F.when(F.col("target").isNotNull(), start)).withColumn(
        "loss_to", F.when(F.col("target").isNotNull(), start + F.char_length("target") - len(END))
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns (array of role, text), losses (array), formatted_chars: parsed from examples' texts and spans only."""
    line = F.concat("prompt", F.coalesce("target", F.lit("")))
    row = formatted.select(
        "conv_id",
        "example",
        line.alias("line"),
        F.when(
            F.col("loss_from").isNotNull(), unescape(F.substring(line, F.col("loss_from") + 1, F.col("loss_to") - F.col("loss_from")))
        ).alias("loss"),
    )
    conv = row.groupBy("conv_id").agg(
        F.max_by("line", "example").alias("line"),
        F.transform(F.array_sort(F.collect_list(F.when(F.col("loss").isNotNull(), F.struct("example", "loss")))), lambda x: x["loss"]).alias("losses"),
        F.sum(F.char_length("line")).alias("formatted_chars"),
    )
    parts = F.expr(f"filter(split(line, '<[|]end[|]>'), p -> p <> '')")
    turn = lambda p: F.struct(
        unescape(F.substring_index(F.substring(p, len(TURN) + 1, 2**31 - 1), TEXT, 1)).alias("role"),
        unescape(F.substring_index(p, TEXT, -1)).alias("text"),
    )
    return conv.select("conv_id", F.transform(parts, turn).alias("turns"), "losses", "formatted_chars")
