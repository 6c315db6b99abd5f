"""Chat formatting by prefix-target expansion, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"
#: Control strings of this template and of others in use: fixed values.
_CONTROL = "([<\\[])(\\||/?s>|/?INST\\]|</?SYS>>)"


def escape(text: Column) -> Column:
    """Control strings broken up by a backslash, backslashes doubled; ``unescape`` undoes it."""
    doubled = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    return F.regexp_replace(doubled, _CONTROL, "$1\\\\$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, "(?s)\\\\(.)", "$1")


def _turn(turn: Column) -> Column:
    role = F.replace(escape(turn["role"]), F.lit("\n"), F.lit("\\\n"))
    return F.concat(F.lit(OPEN), role, F.lit("\n"), escape(turn["text"]), F.lit(CLOSE))


def expand(conversations: DataFrame, target_role: str = "assistant") -> DataFrame:
    """One example per turn of ``target_role``: all turns up to it, only its text trainable.

    Returns conv_id, example (from 1), formatted (context and target), loss_start and
    loss_chars (the trainable characters of ``formatted``, from 0), n_turns, is_last.
    A conversation whose last turn is no target gets one more example that holds all
    its turns and trains nothing (loss_chars 0, loss_start null), so that no turn is lost.

    Turns go by (turn, role, text), nulls first; repeated rows stay repeated; null
    role and text are empty; null conv_id is a conversation of its own; no rows give
    no rows. Other columns are not read. The turns of one conversation meet in one
    task, as each example holds all of them in order; examples are cut from the
    turns one row at a time, so no task holds all prefixes at once.
    """
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    grouped = conversations.select("conv_id", turn.alias("turn")).groupBy("conv_id").agg(F.array_sort(F.collect_list("turn")).alias("turns"))
    ends = F.filter(F.sequence(F.lit(1), F.size("turns")), lambda k: (F.element_at("turns", k)["role"] == target_role) | (k == F.size("turns")))
    each = grouped.select("conv_id", F.transform("turns", _turn).alias("parts"), "turns", F.posexplode(ends).alias("at", "k"))
    target = F.element_at("turns", F.col("k"))
    trains = target["role"] == target_role
    formatted = F.array_join(F.slice("parts", F.lit(1), F.col("k")), "")
    length = F.when(trains, F.length(escape(target["text"]))).otherwise(0)
    return each.select(
        "conv_id",
        (F.col("at") + 1).alias("example"),
        formatted.alias("formatted"),
        F.when(trains, F.length(formatted) - len(CLOSE) - length).alias("loss_start"),
        length.alias("loss_chars"),
        F.col("k").alias("n_turns"),
        (F.col("k") == F.size("turns")).alias("is_last"),
    )


def read_back(examples: DataFrame) -> DataFrame:
    """Per conversation what its examples say: turns (role, text) of the longest, and the trainable texts in order."""
    part = lambda p: F.struct(
        unescape(F.regexp_extract(p, "(?s)^<\\|im_start\\|>((?:[^\\\\\n]|\\\\.)*)\n", 1)).alias("role"),
        unescape(F.regexp_replace(p, "(?s)^<\\|im_start\\|>(?:[^\\\\\n]|\\\\.)*+\n", "")).alias("text"),
    )
    parts = F.filter(F.split("formatted", "<\\|im_end\\|>\n"), lambda p: p != "")
    loss = F.when(F.col("loss_start").isNotNull(), unescape(F.substring(F.col("formatted"), F.col("loss_start") + 1, F.col("loss_chars"))))
    read = examples.select(
        "conv_id", "example", loss.alias("loss"), F.length("formatted").cast("long").alias("chars"),
        F.when(F.col("is_last"), F.transform(parts, part)).alias("turns"),
    )
    joined = F.array_sort(F.collect_list(F.struct("example", "loss")))
    return read.groupBy("conv_id").agg(
        F.first("turns", ignorenulls=True).alias("turns"),
        F.array_join(F.transform(joined, lambda e: F.coalesce(e["loss"], F.lit(""))), "").alias("loss_text"),
        F.sum("chars").alias("formatted_chars"),
    )
