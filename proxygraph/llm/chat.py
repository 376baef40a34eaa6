"""Chat formatting by multi-party perspective rotation, in DataFrame expressions only.

Every participant of a conversation takes the assistant's place once: the dialogue is rendered with that speaker as
assistant, all others as named users and system turns as they are; the mask covers the assistant's words and end marks.
A conversation is rendered in pieces of ``CHUNK`` turns, one after the other and with ranges of their own, so an ordinary one is a single row and one with a third of all
turns is many rows; places are counted by two-level prefix sums, never by gathering a conversation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Written
from .mixing import two_level_sum

CHUNK = 4096
BEGIN, END, SYSTEM = "<|im_start|>", "<|im_end|>", "system"


def _safe(said: Column) -> Column:
    """The opening of a control mark is defused by a blank."""
    return F.replace(said, F.lit("<|"), F.lit("< |"))


def _head(speaker: Column, me: Column) -> Column:
    who = F.when(speaker == SYSTEM, F.lit(SYSTEM)).when(speaker == me, F.lit("assistant")).otherwise(F.concat(F.lit("user name="), speaker))
    return F.concat(F.lit(BEGIN), who, F.lit("\n"))


def rotate_perspectives(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", chunk: int = CHUNK) -> DataFrame:
    """(conv_id, perspective, chunk, n_turns, text, mask): ``mask`` lists the trained character ranges as "lo-hi", space-joined.

    Turns are ordered by turn, speaker and text (null turns last); a null role speaks as "unknown", a null text is empty; repeated rows
    are turns of their own; the opening of a control mark inside a text or a name is defused by a blank, and line ends in a name become blanks.  A conversation of system turns only
    has no participant and gives no row; a null conv_id is a conversation like any other.
    """
    t = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.translate(_safe(F.coalesce(F.col(role_col), F.lit("unknown"))), "\n\r", "  ").alias("speaker"),
        _safe(F.coalesce(F.col(text_col), F.lit(""))).alias("said"), F.monotonically_increasing_id().alias("tie"),
    )
    # windows and joins want a key without nulls
    t = t.withColumn("conv", F.coalesce(F.concat(F.lit("="), F.col("conv_id").cast("string")), F.lit("")))
    order = [F.asc_nulls_last("turn"), "speaker", "said", "tie"]
    parts = int(turns.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = Written(t.repartitionByRange(parts, "conv", *order).withColumn("pid", F.spark_partition_id()).withColumn("one", F.lit(1).cast("long"))).df
    placed = two_level_sum(ranged, ["conv"], order, "one", "place")
    pieces = placed.withColumn("chunk", F.expr(f"(place - 1) div {chunk}")).groupBy("conv", "conv_id", "chunk").agg(F.sort_array(F.collect_list(F.struct("place", "speaker", "said"))).alias("turns"))
    people = ranged.where(F.col("speaker") != SYSTEM).select("conv", F.col("speaker").alias("perspective")).distinct()
    each = pieces.join(people, "conv")
    me = F.col("perspective")
    parts_ = F.transform("turns", lambda x: F.struct(_head(x["speaker"], me).alias("head"), F.concat(x["said"], F.lit(END), F.lit("\n")).alias("body"), ((x["speaker"] == me) & (x["speaker"] != SYSTEM)).alias("mine")))
    each = each.withColumn("parts", parts_)
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        lo = acc["at"] + F.length(x["head"])
        hi = lo + F.length(x["body"])
        span = F.concat_ws("-", lo.cast("string"), (hi - 1).cast("string"))
        return F.struct(hi.alias("at"), F.when(x["mine"], F.array_append(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    mask = F.aggregate("parts", zero, step, lambda acc: F.array_join(acc["spans"], " "))
    text = F.array_join(F.transform("parts", lambda x: F.concat(x["head"], x["body"])), "")
    return each.select("conv_id", "perspective", F.col("chunk").cast("long").alias("chunk"), F.size("turns").cast("long").alias("n_turns"), text.alias("text"), mask.alias("mask"))
