"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example of its own: all preceding turns are context, and only that
reply is trainable. Turns that no example would hold (those after the last assistant turn) come as one
more row without a target, so the formatted output always holds the whole conversation.

A turn reads `<s>role\\ntext</s>`. Control strings inside texts are broken by a backslash after their
first character and backslashes are doubled, so a text can't end its turn or open another one, and
dropping one backslash before each escaped character gives the text back.

Everything is DataFrame functions. The turns of one conversation meet in one array; the last example
of a conversation is one cell with all of its turns anyway, so this array is no larger than the output.

Defined cases: null role or text reads as empty; turns are ordered by (turn, role, text), nulls first,
and repeated rows stay repeated; rows with a null conv_id form one conversation; extra columns are
ignored; an empty table gives no rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

#: Strings that mark structure in common chat templates.
CONTROL = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
OPEN, CLOSE = "<s>", "</s>"


def escape(text: Column) -> Column:
    out = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    for mark in CONTROL:
        out = F.replace(out, F.lit(mark), F.lit(f"{mark[0]}\\{mark[1:]}"))
    return out


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def _role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("\n"), F.lit("\\\n"))


def expand(conversations: DataFrame) -> DataFrame:
    """(conv_id, target, text, loss_start, loss_chars, whole): one row per assistant turn, and one without
    a target (null) where turns follow the last reply. loss_start counts code points from 0; whole marks
    the row that holds every turn."""
    turns = conversations.select(
        "conv_id",
        F.struct(
            F.col("turn").cast("long").alias("turn"),
            F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"),
            F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
        ).alias("t"),
    )
    held = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    shown = held.select(
        "conv_id",
        F.transform("turns", lambda t: F.concat(F.lit(OPEN), _role(t["role"]), F.lit("\n"), escape(t["text"]), F.lit(CLOSE))).alias("shown"),
        F.transform("turns", lambda t: F.when(t["role"] == "assistant", F.length(escape(t["text"])))).alias("reply"),
        F.size("turns").alias("n"),
    )
    ends = F.filter(F.sequence(F.lit(1), F.col("n")), lambda i: F.element_at("reply", i).isNotNull() | (i == F.col("n")))
    return (
        shown.withColumn("end", F.explode(ends))
        .withColumn("text", F.concat_ws("", F.slice("shown", F.lit(1), F.col("end"))))
        .withColumn("loss_chars", F.element_at("reply", F.col("end")))
        .select(
            "conv_id",
            F.when(F.col("loss_chars").isNotNull(), F.col("end") - 1).alias("target"),
            "text",
            (F.length("text") - len(CLOSE) - F.col("loss_chars")).alias("loss_start"),
            "loss_chars",
            (F.col("end") == F.col("n")).alias("whole"),
        )
    )


def parse(text: Column) -> Column:
    """Array of (role, text) read back from a formatted text."""
    parts = F.filter(F.split(text, CLOSE), lambda p: p != "")
    body = F.transform(parts, lambda p: F.substr(p, F.lit(len(OPEN) + 1)))
    head = r"(?s)^((?:[^\\\n]|\\.)*)\n(.*)$"
    return F.transform(
        body,
        lambda p: F.struct(
            unescape(F.regexp_extract(p, head, 1)).alias("role"),
            unescape(F.regexp_extract(p, head, 2)).alias("text"),
        ),
    )


def digest(examples: DataFrame) -> DataFrame:
    """Per conversation what its examples hold, read back from their formatted texts."""
    loss = unescape(F.substr("text", F.col("loss_start") + 1, F.col("loss_chars")))
    back = examples.select(
        "conv_id",
        F.length("text").cast("long").alias("chars"),
        F.when(F.col("target").isNotNull(), F.struct("target", loss.alias("said"))).alias("loss"),
        F.when(F.col("whole"), parse(F.col("text"))).alias("turns"),
    )
    one = back.select(
        "conv_id",
        "chars",
        "loss",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.concat_ws("", F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))), 256).alias("turns_sha256"),
        F.col("turns").isNotNull().alias("has"),
    )
    said = F.concat_ws("", F.transform(F.sort_array(F.collect_list("loss")), lambda x: x["said"]))
    return (
        one.groupBy("conv_id")
        .agg(
            F.max(F.when(F.col("has"), F.col("n_turns"))).alias("n_turns"),
            F.max(F.when(F.col("has"), F.col("turns_sha256"))).alias("turns_sha256"),
            said.alias("said"),
            F.sum("chars").alias("formatted_chars"),
        )
        .select("conv_id", "n_turns", "turns_sha256", F.length("said").cast("long").alias("loss_chars"), F.sha2("said", 256).alias("loss_sha256"), "formatted_chars")
    )
