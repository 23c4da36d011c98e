r"""Chat formatting: typed content parts to one training string and a loss mask.

A message is a role and an array of parts (type, text, ref, tokens). Text parts
are escaped; image, audio and document parts become one placeholder each, which
stands for ``tokens`` tokens of the model, and their ref is kept in order.

Control strings begin with ``<|``. In texts ``&`` becomes ``&amp;`` and ``<|``
becomes ``&lt;|``, so no text can end a turn, and ``parse`` gets each text back.
In roles a line break becomes ``&#10;`` as well.

Defined results: null roles and texts are empty; rows of the same turn number
follow by role, then text; repeated rows are repeated turns; an empty table
gives no conversation; a conversation's turns meet in one row, as its digest
needs them in order, and no other group is gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import text_of

START, END = "<|im_start|>", "<|im_end|>\n"
PLACEHOLDERS = {"image": "<|image|>", "audio": "<|audio|>", "document": "<|document|>"}
PART = "struct<type:string,text:string,ref:string,tokens:bigint>"


def escape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("&"), F.lit("&amp;")), F.lit("<|"), F.lit("&lt;|"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("&lt;|"), F.lit("<|")), F.lit("&amp;"), F.lit("&"))


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("\n"), F.lit("&#10;"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(role, F.lit("&#10;"), F.lit("\n")))


def visit(part: Column) -> Column:
    """What one part becomes. A part of another type is text."""
    out = escape(F.coalesce(part["text"], F.lit("")))
    for kind, mark in PLACEHOLDERS.items():
        out = F.when(part["type"] == kind, F.lit(mark)).otherwise(out)
    return out


def text_part(text: Column) -> Column:
    """A text as the only part of a message."""
    none = F.lit(None)
    return F.array(F.struct(F.lit("text").alias("type"), text.alias("text"), none.cast("string").alias("ref"), none.cast("bigint").alias("tokens")))


def format_messages(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", parts: str = "parts", trained: str = "assistant") -> DataFrame:
    """One row per conversation.

    formatted string; loss array<struct<start,stop>> of code points in it (the
    bodies of ``trained`` turns); attachments array<struct<turn_at,type,ref>> in
    order; attachment_tokens long.
    """
    m = F.struct(F.col(turn).alias("turn"), text_of(role).alias("role"), F.coalesce(F.col(parts), F.array().cast(f"array<{PART}>")).cast(f"array<{PART}>").alias("parts"))
    g = messages.select(F.col(conv), m.alias("m")).groupBy(conv).agg(F.array_sort(F.collect_list("m")).alias("ms"))
    piece = lambda x: F.struct(
        (x["role"] == trained).alias("on"),
        F.concat(F.lit(START), escape_role(x["role"]), F.lit("\n")).alias("head"),
        F.array_join(F.transform(x["parts"], visit), "").alias("body"),
    )
    g = g.withColumn("pieces", F.transform("ms", piece))
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,stop:bigint>>").alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["head"])
        stop = start + F.length(x["body"])
        return F.struct((stop + F.lit(len(END))).alias("at"), F.when(x["on"], F.concat(acc["spans"], F.array(F.struct(start.alias("start"), stop.alias("stop"))))).otherwise(acc["spans"]).alias("spans"))

    attached = F.flatten(F.transform("ms", lambda x, i: F.transform(F.filter(x["parts"], lambda p: p["type"].isin(*PLACEHOLDERS)), lambda p: F.struct(i.alias("turn_at"), p["type"].alias("type"), p["ref"].alias("ref"), F.coalesce(p["tokens"], F.lit(1)).alias("tokens")))))
    return g.select(
        conv,
        F.array_join(F.transform("pieces", lambda x: F.concat(x["head"], x["body"], F.lit(END))), "").alias("formatted"),
        F.aggregate("pieces", zero, step, lambda acc: acc["spans"]).alias("loss"),
        attached.alias("attachments"),
    ).withColumn("attachment_tokens", F.aggregate("attachments", F.lit(0).cast("long"), lambda a, x: a + x["tokens"]))


def parse(formatted: Column) -> Column:
    """The turns read back from a formatted string: array<struct<role,text>>, unescaped."""
    blocks = F.split(formatted, r"<\|im_end\|>\n", -1)
    blocks = F.slice(blocks, 1, F.size(blocks) - 1)

    def turn(b: Column) -> Column:
        cut = F.instr(b, "\n")
        return F.struct(unescape_role(F.substring(b, F.lit(len(START) + 1), cut - F.lit(len(START) + 1))).alias("role"), unescape(F.substring(b, cut + 1, F.length(b))).alias("text"))

    return F.transform(blocks, turn)


def masked(formatted: Column, loss: Column) -> Column:
    """All text under the loss mask, cut from the formatted string and unescaped."""
    return F.array_join(F.transform(loss, lambda s: unescape(F.substring(formatted, (s["start"] + 1).cast("int"), (s["stop"] - s["start"]).cast("int")))), "")
