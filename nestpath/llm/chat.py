"""Chat formatting in Spark expressions only: turns sorted, merged and joined into one marked text, and read back.

A block is ``<s>[INST]role[/INST]text</s>``; texts of adjacent turns with one role share a block, ``[NEXT]``
between them. Inside roles and texts the characters that begin a mark or an escape are replaced, so that no text
can hold a mark: a backslash becomes backslash-b, ``[`` backslash-l, ``<`` backslash-t.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize

#: The marks of the template and the escapes, in the order in which they are applied.
OPEN, ROLE_END, NEXT, CLOSE = "<s>[INST]", "[/INST]", "[NEXT]", "</s>"
ESCAPES = (("\\", "\\b"), ("[", "\\l"), ("<", "\\t"))


def escape(text: Column) -> Column:
    for plain, coded in ESCAPES:
        text = F.replace(text, F.lit(plain), F.lit(coded))
    return text


def unescape(text: Column) -> Column:
    for plain, coded in reversed(ESCAPES):
        text = F.replace(text, F.lit(coded), F.lit(plain))
    return text


def format_chats(turns: DataFrame, learn_role: str = "assistant", conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, formatted, loss_spans array<struct<start, length>>), one row a conversation.

    Turns stand by number, ties by role and text; null numbers first; null roles and texts are empty; repeated
    rows are repeated turns. Spans are places of code points in ``formatted`` that hold escaped texts of
    ``learn_role``, one a turn, empty texts included. A conversation is one value and must fit a row.
    """
    rows = turns.select(F.col(conv).cast("long").alias("conv_id"), F.struct(F.col(turn).alias("turn"), F.coalesce(role, F.lit("")).alias("role"), F.coalesce(text, F.lit("")).alias("text")).alias("t"))
    rows = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    # Adjacent turns of one role merge: a turn starts a block unless its role is that of the turn before it.
    piece = lambda i, t: F.struct(
        F.when((i > 0) & (F.get("ts", i - 1)["role"] == t["role"]), F.lit(NEXT))
        .otherwise(F.concat(F.when(i > 0, F.lit(CLOSE)).otherwise(F.lit("")), F.lit(OPEN), escape(t["role"]), F.lit(ROLE_END)))
        .alias("mark"),
        escape(t["text"]).alias("body"),
        (t["role"] == learn_role).alias("learn"),
    )
    rows = rows.select("conv_id", F.transform("ts", lambda t, i: piece(i, t)).alias("ps"))
    lengths = F.transform("ps", lambda p: F.struct((F.length(p["mark"])).alias("m"), F.length(p["body"]).alias("b"), p["learn"].alias("learn")))
    start = F.struct(F.lit(0).cast("int").alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans"))
    walk = F.aggregate(
        lengths,
        start,
        lambda acc, p: F.struct(
            (acc["at"] + p["m"] + p["b"]).alias("at"),
            F.when(p["learn"], F.concat(acc["spans"], F.array(F.struct((acc["at"] + p["m"]).alias("start"), p["b"].alias("length"))))).otherwise(acc["spans"]).alias("spans"),
        ),
        lambda acc: acc["spans"],
    )
    whole = F.concat(F.array_join(F.transform("ps", lambda p: F.concat(p["mark"], p["body"])), ""), F.lit(CLOSE))
    return rows.select("conv_id", whole.alias("formatted"), walk.alias("loss_spans"))


def read_turns(formatted: Column) -> Column:
    """array<struct<role, text>> of a formatted conversation, merged turns apart again."""
    blocks = F.filter(F.split(formatted, r"</s>", -1), lambda b: b != "")
    one = lambda b: F.transform(
        F.split(F.substring_index(b, ROLE_END, -1), r"\[NEXT\]", -1),
        lambda x: F.struct(unescape(F.replace(F.substring_index(b, ROLE_END, 1), F.lit(OPEN), F.lit(""))).alias("role"), unescape(x).alias("text")),
    )
    return F.flatten(F.transform(blocks, one))


def loss_text(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped, nothing between."""
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"] + 1, s["length"]))), "")


def digests(turns: DataFrame, learn_role: str = "assistant") -> DataFrame:
    """Format, write, read back, and describe each conversation by counts and hashes."""
    stored = materialize(format_chats(turns, learn_role), "chats")
    rows = stored.select("conv_id", "formatted", read_turns(F.col("formatted")).alias("ts"), loss_text(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    listed = F.array_join(F.transform("ts", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return rows.select(
        "conv_id",
        F.size("ts").cast("long").alias("n_turns"),
        F.sha2(listed.cast("binary"), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
