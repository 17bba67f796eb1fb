"""Chat formatting with a grammar round trip, in DataFrame functions only.

A conversation is rendered turn by turn and parsed again by a fixed grammar, in which a bare
control string inside a turn is an error. Turns that the parser doesn't give back as they
were are escaped and rendered anew. The parse of the final text must equal the source: a
conversation that still differs raises an error.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, ROLE_END, CLOSE = "<|im_start|>", "<|im_sep|>", "<|im_end|>"
#: Strings that no text may hold as they are: this template's marks and those of other common ones.
CONTROL = (OPEN, ROLE_END, CLOSE, "<|endoftext|>", "<|system|>", "<|user|>", "<|assistant|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")


def _java(text: str) -> str:
    return re.sub(r"([\\|\[\](){}.*+?^$])", r"\\\1", text)


def _control_start() -> str:
    starts: dict[str, list[str]] = {}
    for c in CONTROL:
        starts.setdefault(c[0], []).append(_java(c[1:]))
    return "|".join(f"{_java(a)}(?={'|'.join(rest)})" for a, rest in starts.items())


def escaped(text: Column) -> Column:
    """Backslashes doubled, and one put after the first character of each control string."""
    doubled = F.regexp_replace(text, r"\\", r"\\\\")
    return F.regexp_replace(doubled, f"({_control_start()})", r"$1\\")


def unescaped(text: Column) -> Column:
    """The inverse of `escaped`: of two backslashes one stays, a single one goes."""
    return F.regexp_replace(text, r"\\(\\?)", "$1")


def rendered(role: Column, text: Column) -> Column:
    return F.concat(F.lit(OPEN), role, F.lit(ROLE_END), text, F.lit(CLOSE))


def parsed(formatted: Column) -> Column:
    """array<struct<role, text>> of a formatted text, with escapes undone; a turn with a bare control string in it is null."""
    pieces = F.split(formatted, _java(CLOSE), -1)
    turns = F.slice(pieces, F.lit(1), F.greatest(F.size(pieces) - 1, F.lit(0)))

    def turn(piece: Column) -> Column:
        head = F.substring_index(piece, ROLE_END, 1)
        role, text = F.substr(head, F.lit(len(OPEN) + 1)), F.substr(piece, F.length(head) + len(ROLE_END) + 1)
        return F.when(~F.concat(role, F.lit("\n"), text).rlike(_control_start()), F.struct(unescaped(role).alias("role"), unescaped(text).alias("text")))

    return F.transform(turns, turn)


def format_conversations(turns: DataFrame, loss_role: str = "assistant", conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row per conversation: id, formatted, loss_spans, turns (read back), identical, escaped_turns.

    loss_spans are code point ranges [start, end) of `formatted` that hold the texts of
    `loss_role`, escapes included. Turns go by turn number, ties by role, then text; null
    turn numbers come first. Null roles and texts are empty strings; a null conversation id
    is one conversation. Repeated rows are turns of their own. An empty table gives no rows.
    Other columns are ignored. A conversation must fit in one string (2 GB).
    """
    plain = turns.select(
        F.col(conv_col).alias("conv"),
        F.col(turn_col).alias("at"),
        F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    )
    source = F.array(F.struct("role", "text"))
    tried = plain.withColumn("clash", ~parsed(rendered(F.col("role"), F.col("text"))).eqNullSafe(source))
    safe = tried.withColumn("role_out", F.when(F.col("clash"), escaped(F.col("role"))).otherwise(F.col("role"))).withColumn("text_out", F.when(F.col("clash"), escaped(F.col("text"))).otherwise(F.col("text")))
    row = F.struct("at", "role", "text", F.length("role_out").alias("head"), F.length("text_out").alias("body"), rendered(F.col("role_out"), F.col("text_out")).alias("out"), F.col("clash").cast("int").alias("clash"))
    grouped = safe.select("conv", row.alias("row")).groupBy("conv").agg(F.sort_array(F.collect_list("row")).alias("rows"))
    formatted = grouped.withColumn("formatted", F.array_join(F.transform("rows", lambda r: r["out"]), ""))
    given = F.transform("rows", lambda r: F.struct(r["role"].alias("role"), r["text"].alias("text")))
    read = formatted.withColumn("turns", parsed(F.col("formatted"))).withColumn("identical", F.col("turns").eqNullSafe(given))
    around = len(OPEN) + len(ROLE_END) + len(CLOSE)

    def advance(state: Column, r: Column) -> Column:
        start = state["at"] + len(OPEN) + r["head"] + len(ROLE_END)
        spans = F.when(r["role"] == loss_role, F.concat(state["spans"], F.array(F.struct(start.alias("start"), (start + r["body"]).alias("end"))))).otherwise(state["spans"])
        return F.struct((state["at"] + around + r["head"] + r["body"]).alias("at"), spans.alias("spans"))

    begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))
    return read.select(
        F.col("conv").alias(conv_col),
        F.when(F.col("identical"), F.col("formatted")).otherwise(F.raise_error(F.lit("a conversation does not parse back to its turns"))).alias("formatted"),
        F.aggregate("rows", begin, advance, lambda s: s["spans"]).alias("loss_spans"),
        "turns",
        "identical",
        F.aggregate("rows", F.lit(0), lambda n, r: n + r["clash"]).alias("escaped_turns"),
    )


def under_mask(formatted: Column, spans: Column) -> Column:
    """The texts under the loss mask, escapes undone, one after the other."""
    return F.array_join(F.transform(spans, lambda s: unescaped(F.substr(formatted, s["start"] + 1, s["end"] - s["start"]))), "")
