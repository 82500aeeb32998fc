"""Chat formatting by prefix-target expansion: each assistant turn becomes an example of its own,
with all turns before it as context and only that reply trainable.

A turn is written ``<|im_start|>role\\ntext<|im_end|>\\n``. Inside roles and texts a backslash is
doubled, ``<|`` becomes ``<\\|`` and a line break in a role becomes ``<\\n``: a single backslash
between these characters never comes from a text, so the way back is exact and no text can hold
a mark of the template. Turns after the last reply belong to no target; they are kept in one
``tail`` row without a trainable part, so that the output holds each conversation whole.

Only DataFrame functions are used. A conversation is one row while it is formatted.

Defined results: null texts and roles are empty; turns are ordered by number, then role, then
text, nulls first; repeated rows are turns of their own; a null conversation id is one
conversation; roles count as the assistant's only if they equal ``assistant``; an empty table
gives no examples; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>\n"
REPLY = "assistant"


def escape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("\n"), F.lit("<\\n"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(role, F.lit("<\\n"), F.lit("\n")))


def expand(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """``conv_id, example, is_tail, n_turns, formatted, loss_start, loss_length``: the trainable
    part is ``substring(formatted, loss_start, loss_length)``."""
    one = F.struct(F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    conv = turns.groupBy(F.col(conv_col).alias("conv_id")).agg(F.sort_array(F.collect_list(one)).alias("turns"))
    written = F.transform("turns", lambda t: F.concat(F.lit(START), escape_role(t["role"]), F.lit("\n"), escape(t["text"]), F.lit(END)))
    last = F.size("turns")
    replies = F.filter(F.sequence(F.lit(1), last), lambda i: (F.element_at("turns", i)["role"] == REPLY) | (i == last))
    conv = conv.select("conv_id", "turns", written.alias("written"), F.posexplode(replies).alias("example", "at"))
    reply = F.element_at("turns", F.col("at"))
    return conv.select(
        "conv_id",
        F.col("example"),
        (reply["role"] != REPLY).alias("is_tail"),
        F.col("at").alias("n_turns"),
        F.array_join(F.slice("written", F.lit(1), F.col("at")), "").alias("formatted"),
        (F.length(F.array_join(F.slice("written", F.lit(1), F.col("at") - 1), "")) + len(START) + len(REPLY) + 2).alias("loss_start"),
        F.when(reply["role"] == REPLY, F.length(escape(reply["text"]))).otherwise(0).alias("loss_length"),
    )


def read_turns(formatted: Column) -> Column:
    """The turns of a formatted conversation: array of (role, text)."""
    parts = F.split(formatted, r"<\|im_end\|>\n", -1)
    parts = F.slice(parts, F.lit(1), F.size(parts) - 1)
    body = lambda p: F.substring(p, F.lit(len(START) + 1), F.length(p))

    def turn(p):
        role = F.substring_index(body(p), "\n", 1)
        text = F.substring(body(p), F.length(role) + 2, F.length(p))
        return F.struct(unescape_role(role).alias("role"), unescape(text).alias("text"))

    return F.transform(parts, turn)


def read_back(examples: DataFrame) -> DataFrame:
    """``conv_id, n_turns, turns, loss_text, n_examples, formatted_chars`` from the formatted text."""
    loss = F.struct("example", F.expr("substring(formatted, loss_start, loss_length)").alias("text"))
    whole = examples.groupBy("conv_id").agg(
        F.max_by("formatted", "n_turns").alias("formatted"),
        F.sort_array(F.collect_list(F.when(~F.col("is_tail"), loss))).alias("losses"),
        F.count(F.when(~F.col("is_tail"), 1)).alias("n_examples"),
        F.sum(F.length("formatted")).alias("formatted_chars"),
    )
    whole = whole.withColumn("turns", read_turns(F.col("formatted")))
    loss_text = F.array_join(F.transform("losses", lambda x: unescape(x["text"])), "")
    return whole.select("conv_id", F.size("turns").cast("long").alias("n_turns"), "turns", loss_text.alias("loss_text"), "n_examples", F.col("formatted_chars").cast("long").alias("formatted_chars"))
