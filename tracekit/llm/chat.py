"""Chat formatting by prefix-target expansion.

Every assistant turn becomes one example: all turns before it are context, and only its reply is trainable.  Turns
after the last reply (or of a conversation without one) make a last example with an empty trainable range, so nothing
of the input is lost.  A turn reads ``<|im_start|>role NEWLINE text<|im_end|> NEWLINE``; marks inside roles and texts
are escaped with one more backslash between ``<`` and ``|``, which is taken out again when read back.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

START, END, TRAINED = "<|im_start|>", "<|im_end|>", "assistant"


def escape(col):
    return F.regexp_replace(col, r"<(\\*)\|", r"<\\$1|")


def unescape(col):
    return F.regexp_replace(col, r"<\\(\\*)\|", r"<$1|")


def _role(col):
    """Roles stay on one line."""
    return F.replace(F.replace(escape(col), F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A"))


def _unrole(col):
    return unescape(F.replace(F.replace(col, F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%")))


def _gathered(turns: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    role = F.coalesce(F.col("role"), F.lit(""))
    frame = F.concat(F.lit(START), _role(role), F.lit("\n"), escape(text), F.lit(f"{END}\n"))
    turn = F.struct(F.col("turn").alias("turn"), role.alias("role"), text.alias("text"), frame.alias("frame"))
    return turns.groupBy("conv_id").agg(F.array_sort(F.collect_list(turn)).alias("turns"))


def expand(turns: DataFrame) -> DataFrame:
    """(conv_id, example, formatted, loss_start, loss_chars): one row per assistant turn, and one for turns after the last.

    Rows of a conversation are ordered by (turn, role, text), nulls first; null texts and roles count as empty; repeated
    rows are turns of their own; a null conv_id is a conversation too.  loss_start counts characters from 0 in
    `formatted`, loss_chars is the escaped reply's length.  Only conv_id, turn, role and text are read; no rows give no
    examples.
    """
    n = F.size("turns")
    ends = F.filter(F.sequence(F.lit(1), n), lambda i: (F.element_at("turns", i)["role"] == TRAINED) | (i == n))
    rows = _gathered(turns).select("conv_id", "turns", F.posexplode(ends).alias("example", "upto"))
    last = F.element_at("turns", F.col("upto"))
    formatted = F.array_join(F.transform(F.slice("turns", 1, F.col("upto")), lambda t: t["frame"]), "")
    trained = last["role"] == TRAINED
    tail = F.length(F.concat(escape(last["text"]), F.lit(f"{END}\n")))
    return rows.select(
        "conv_id", "example", formatted.alias("formatted"),
        F.when(trained, F.length(formatted) - tail).otherwise(F.length(formatted)).cast("long").alias("loss_start"),
        F.when(trained, F.length(escape(last["text"]))).otherwise(0).cast("long").alias("loss_chars"),
    )


def read_back(examples: DataFrame) -> DataFrame:
    """(conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars), from formatted examples alone."""
    mask = unescape(F.substring(F.col("formatted"), F.col("loss_start").cast("int") + 1, F.col("loss_chars").cast("int")))
    parts = F.filter(F.split("formatted", r"<\|im_end\|>\n"), lambda x: x != "")
    body = F.transform(parts, lambda x: F.substring(x, F.lit(len(START) + 1), F.length(x)))
    turn = F.transform(body, lambda x: F.concat(_unrole(F.substring_index(x, "\n", 1)), F.lit("\n"), unescape(F.substring(x, F.length(F.substring_index(x, "\n", 1)) + 2, F.length(x))), F.lit("\n")))
    per = examples.groupBy("conv_id").agg(
        F.max_by("formatted", "example").alias("formatted"), F.sum(F.length("formatted")).cast("long").alias("formatted_chars"),
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("example", mask.alias("loss")))), lambda x: x["loss"]), "").alias("loss"),
    )
    per = per.withColumn("turn", turn)
    return per.select(
        "conv_id", F.size("turn").cast("long").alias("n_turns"), F.sha2(F.array_join("turn", ""), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), "formatted_chars",
    )
