"""Chat formatting by prefix-target expansion, in DataFrame operations only.

A turn is written as ``<s>[role]`` line feed text ``</s>``. In roles and texts the signs
that could begin a mark are escaped (``~`` as ``~0``, ``<`` as ``~1``, ``[`` as ``~2``,
``]`` as ``~3``), so no text can forge a turn and every text can be read back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Sign and its escape, in the order of escaping; reading back goes backwards.
ESCAPES = [("~", "~0"), ("<", "~1"), ("[", "~2"), ("]", "~3")]
OPEN, MIDDLE, CLOSE = "<s>[", "]\n", "</s>"


def escape(text: Column) -> Column:
    for sign, code in ESCAPES:
        text = F.replace(text, F.lit(sign), F.lit(code))
    return text


def unescape(text: Column) -> Column:
    for sign, code in reversed(ESCAPES):
        text = F.replace(text, F.lit(code), F.lit(sign))
    return text


def format_chats(conversations: DataFrame) -> DataFrame:
    """``conv_id, segments array<struct<text, trainable>>, transcript``: one row per conversation.

    Segments are marks and texts in order of ``turn`` (null turns first, ties by role and
    text, repeated rows kept); joined they are the transcript. Only the texts of assistant
    turns are trainable. Null texts and roles are empty. Rows with a null id are one conversation.
    """
    turns = conversations.select(
        "conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    )
    written = turns.select(
        "conv_id",
        F.struct(
            F.col("turn"),
            F.col("role").alias("role"),
            F.concat(F.lit(OPEN), escape(F.col("role")), F.lit(MIDDLE)).alias("head"),
            escape(F.col("text")).alias("text"),
        ).alias("t"),
    )
    listed = written.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    segments = F.flatten(
        F.transform(
            "turns",
            lambda t: F.array(
                F.struct(t["head"].alias("text"), F.lit(False).alias("trainable")),
                F.struct(t["text"].alias("text"), (t["role"] == "assistant").alias("trainable")),
                F.struct(F.lit(CLOSE).alias("text"), F.lit(False).alias("trainable")),
            ),
        )
    )
    return listed.select("conv_id", segments.alias("segments")).select(
        "conv_id", "segments", F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("transcript")
    )


def examples(formatted: DataFrame, outer: bool = False) -> DataFrame:
    """Every assistant turn as an example of its own: ``conv_id, example, text, target_start, target_chars, transcript``.

    ``text`` is the transcript up to and with the reply and its closing mark: all turns before
    it are context, and the loss covers the ``target_chars`` code points from ``target_start``
    on, the reply, alone. Only the places are exploded, and each row cuts its own prefix, so a
    long conversation is never held once per reply. A conversation without an assistant turn
    has no example; with ``outer`` it has one row of nulls. Rows keep the conversations'
    partitioning, so they can be gathered again without a shuffle.
    """
    none = F.array().cast("array<struct<s:long,n:long>>")
    spans = F.aggregate(
        "segments",
        F.struct(F.lit(0).cast("long").alias("at"), none.alias("spans")),
        lambda a, s: F.struct(
            (a["at"] + F.char_length(s["text"])).alias("at"),
            F.when(
                s["trainable"],
                F.array_append(a["spans"], F.struct(a["at"].alias("s"), F.char_length(s["text"]).cast("long").alias("n"))),
            )
            .otherwise(a["spans"])
            .alias("spans"),
        ),
    )["spans"]
    explode = F.posexplode_outer if outer else F.posexplode
    end = (F.col("span.s") + F.col("span.n") + len(CLOSE)).cast("int")
    return formatted.select("conv_id", "transcript", explode(spans).alias("example", "span")).select(
        "conv_id",
        "example",
        F.substr("transcript", F.lit(1), end).alias("text"),
        F.col("span.s").alias("target_start"),
        F.col("span.n").alias("target_chars"),
        "transcript",
    )


def target(escaped: bool = False) -> Column:
    """The text under an example's loss mask."""
    own = F.substr("text", (F.col("target_start") + 1).cast("int"), F.col("target_chars").cast("int"))
    return own if escaped else unescape(own)


def context() -> Column:
    """What an example's model sees before the reply."""
    return F.substr("text", F.lit(1), F.col("target_start").cast("int"))


def read_back(expanded: DataFrame) -> DataFrame:
    """``conv_id, turns array<struct<role, text>>, losses array<string>, transcript`` from (outer) examples.

    Turns are parsed from the transcript, losses read from each example under its own mask.
    """
    kept = F.when(F.col("example").isNotNull(), F.struct("example", target().alias("loss")))
    gathered = expanded.groupBy("conv_id").agg(F.sort_array(F.collect_list(kept)).alias("kept"), F.first("transcript").alias("transcript"))
    parts = F.split("transcript", CLOSE)
    turns = F.transform(
        F.slice(parts, 1, F.size(parts) - 1),
        lambda b: F.struct(
            unescape(F.substring_index(F.substr(b, F.lit(len(OPEN) + 1)), MIDDLE, 1)).alias("role"),
            unescape(F.substr(b, F.instr(b, MIDDLE) + len(MIDDLE))).alias("text"),
        ),
    )
    return gathered.select("conv_id", turns.alias("turns"), F.col("kept.loss").alias("losses"), "transcript")


def digest(conversations: DataFrame) -> DataFrame:
    """The contract's columns, all read back from the expanded examples."""
    back = read_back(examples(format_chats(conversations), outer=True))
    all_turns = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join("losses", "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(all_turns, 256).alias("turns_sha256"),
        F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.char_length("transcript").cast("long").alias("formatted_chars"),
        F.size("losses").cast("long").alias("n_examples"),
    )
