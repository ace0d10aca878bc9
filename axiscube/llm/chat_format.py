"""Chat formatting from event logs, with DataFrame functions only.

A log row is an event: a message opens a message at its sequence number, a delta adds text to its target message, an
edit replaces the target's text, a regeneration replaces it and takes back the messages after the target. Conversations
are partitioned once; windows over their sequence, and a fold over their regenerations, give the final messages, which are
rendered as segments: text outside and inside the loss mask.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"


def escape(c: Column) -> Column:
    """A backslash more between < and |, so that no text holds a control string."""
    return F.regexp_replace(c, r"<(\\*)\|", r"<$1\\|")


def unescape(c: Column) -> Column:
    return F.regexp_replace(c, r"<(\\*)\\\|", "<$1|")


def escape_role(c: Column) -> Column:
    out = c
    for ch in "%\n<|":
        out = F.replace(out, F.lit(ch), F.lit(f"%{ord(ch):02X}"))
    return out


def unescape_role(c: Column) -> Column:
    out = c
    for ch in "|<\n%":
        out = F.replace(out, F.lit(f"%{ord(ch):02X}"), F.lit(ch))
    return out


def message_events(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Events of a table of finished messages: one for each row, in the order of turn (nulls first), role and text. Null text and role: empty."""
    slim = messages.select(F.col(conv).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    seq = F.row_number().over(Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text")).cast("long")
    return slim.withColumn("seq", seq).select("conv_id", "seq", F.lit("message").alias("kind"), F.col("seq").alias("target"), "role", "text")


KINDS = ("message", "regenerate", "edit", "delta")  # in the order in which events of one sequence number apply


def _standing(regenerations: Column) -> Column:
    """Of a conversation's (pos, opened, target) in order: the regenerations that took effect, less those that a later one of the same or an earlier target covers."""

    def step(kept: Column, r: Column) -> Column:
        lives = ~F.exists(kept, lambda k: (k["pos"] > r["opened"]) & (k["target"] < r["target"]))
        return F.when(lives, F.concat(F.filter(kept, lambda k: k["target"] < r["target"]), F.array(F.struct(r["pos"].alias("pos"), r["target"].alias("target"))))).otherwise(kept)

    return F.aggregate(regenerations, F.array().cast("array<struct<pos:bigint,target:bigint>>"), step)


def fold(events: DataFrame) -> DataFrame:
    """Final messages (conv_id, seq, role, text) of (conv_id, seq, kind, target, role, text).

    Kinds are message, delta, edit and regenerate; target is the sequence number of the message that the event is about (null: the event's own).
    Events of one sequence number apply in the order of KINDS, text, target and role; a message that is opened again starts anew. Events of other or null kinds or without a sequence
    number, and events about a message that is not there, or that a regeneration has taken back when they come, have no effect: such a regeneration takes nothing back.
    Null text is empty. A conversation is sorted by windows, which spill; of its events only the sequence numbers of regenerations are gathered in one value.
    """
    kind_order = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind"))
    log = events.where(F.col("seq").isNotNull() & F.col("kind").isin(*KINDS)).select(
        "conv_id", F.col("seq").cast("long").alias("seq"), "kind", F.coalesce("target", "seq").cast("long").alias("target"), "role", F.coalesce("text", F.lit("")).alias("text"), kind_order.alias("o")
    )
    log = log.repartition("conv_id")
    whole = Window.partitionBy("conv_id").orderBy("seq", "o", "text", "target", F.coalesce("role", F.lit("")))
    log = log.withColumn("pos", F.row_number().over(whole).cast("long"))
    per = Window.partitionBy("conv_id", "target").orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    opens = F.col("kind") == "message"
    log = log.withColumns(
        {
            "opened": F.max(F.when(opens, F.col("pos"))).over(per),
            "epoch": F.sum((F.col("kind") != "delta").cast("int")).over(per),
            "role": F.last(F.when(opens, F.coalesce("role", F.lit(""))), ignorenulls=True).over(per),
        }
    ).where("opened is not null")
    # An event counts unless a regeneration that took effect came after its message was opened and was about an earlier one.
    gathered = F.array_sort(F.collect_list(F.struct("pos", "opened", "target")))
    taken = log.where("kind = 'regenerate'").groupBy("conv_id").agg(_standing(gathered).alias("_taken")).withColumnRenamed("conv_id", "_conv")
    log = log.join(taken, F.col("conv_id").eqNullSafe(F.col("_conv")), "left")
    gone = F.exists("_taken", lambda r: (r["pos"] > F.col("opened")) & (r["target"] < F.col("target")))
    log = log.where(~F.coalesce(gone, F.lit(False)))
    parts = F.collect_list(F.struct("pos", "text"))
    folded = log.groupBy("conv_id", "target", "epoch").agg(parts.alias("parts"), F.first("role").alias("role"))
    last = F.max_by(F.struct("role", "parts"), "epoch")
    return (
        folded.groupBy("conv_id", "target")
        .agg(last.alias("m"))
        .select("conv_id", F.col("target").alias("seq"), "m.role", F.array_join(F.transform(F.array_sort("m.parts"), lambda p: p["text"]), "").alias("text"))
    )


def render(messages: DataFrame, trained_role: str = "assistant") -> DataFrame:
    """(conv_id, n_turns long, segments) of final messages: segments of (text, loss) whose concatenation is the formatted text.

    Each turn is <|im_start|>role, a line break, the escaped text, <|im_end|> and a line break; the loss mask covers the escaped texts of `trained_role`.
    """
    turns = F.array_sort(F.collect_list(F.struct("seq", "role", "text")))

    def segments(m):
        return F.array(
            F.struct(F.concat(F.lit(START), escape_role(m["role"]), F.lit("\n")).alias("text"), F.lit(False).alias("loss")),
            F.struct(escape(m["text"]).alias("text"), (m["role"] == trained_role).alias("loss")),
            F.struct(F.lit(END + "\n").alias("text"), F.lit(False).alias("loss")),
        )

    return messages.groupBy("conv_id").agg(turns.alias("t")).select("conv_id", F.size("t").cast("long").alias("n_turns"), F.flatten(F.transform("t", segments)).alias("segments"))


def formatted(segments: Column) -> Column:
    return F.array_join(F.transform(segments, lambda s: s["text"]), "")


def loss_text(segments: Column) -> Column:
    """All text under the loss mask, unescaped a segment at a time."""
    return F.array_join(F.transform(F.filter(segments, lambda s: s["loss"]), lambda s: unescape(s["text"])), "")


def parse(text: Column) -> Column:
    """The turns (role, text) read back from a formatted text."""
    pieces = F.split(text, r"<\|im_start\|>")
    pieces = F.slice(pieces, F.lit(2), F.greatest(F.size(pieces) - 1, F.lit(0)))

    def turn(p):
        head = F.substring_index(p, "\n", 1)
        body = F.substring(p, F.length(head) + 2, F.length(p) - F.length(head) - 1 - len(END) - 1)
        return F.struct(unescape_role(head).alias("role"), unescape(body).alias("text"))

    return F.transform(pieces, turn)


def format_chats(events: DataFrame, trained_role: str = "assistant") -> DataFrame:
    """(conv_id, n_turns, segments, formatted) of an event log: fold, then render. An empty log gives no rows."""
    return render(fold(events), trained_role).withColumn("formatted", formatted(F.col("segments")))
