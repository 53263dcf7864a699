"""Multi-party perspective rotation of dialogues.

Every participant of a conversation becomes the assistant once: turns of that speaker are rendered
as the assistant's and carry loss, all others are named users and are masked. Speakers in
``context`` (system messages) keep their place in every rendering and take no perspective.

A conversation is rendered in parts of ``PART`` turn numbers, and a part with more turns, where numbers repeat or are missing, in
slices of ``PART`` turns, so no group grows with a conversation's length. The turns are gathered once; only the
finished renderings are multiplied.

Defined cases: a null or empty text is an empty message; a null speaker is a participant of its own, without a name
and with a null ``speaker``; a null turn stands before all others, in part -1; equal turn numbers are ordered by speaker (null
first) and text; rows that repeat one turn in all four columns count once; null conv_id is a conversation of its
own; a conversation of context speakers alone has no perspective and gives no row; "<|" in a text or name is written
"<\\|", so that no text can pass for a marker; very long texts stay whole; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.order import numbered

PART = 256
CONTEXT = ("system",)


def _sliced(turns: DataFrame, part: int) -> DataFrame:
    """Distinct turns (conv_id, part, slice, turn, role, text)."""
    of = F.coalesce(F.floor(F.col("turn").cast("long") / part), F.lit(-1)).cast("long").alias("part")
    written = lambda c: F.replace(c.cast("string"), F.lit("<|"), F.lit("<\\|"))
    one = turns.select(
        F.col("conv_id").cast("long"), of, F.col("turn").cast("long"), written(F.col("role")).alias("role"), F.coalesce(written(F.col("text")), F.lit("")).alias("text"),
    ).distinct()
    many = turns.select(F.col("conv_id").cast("long"), of).groupBy("conv_id", "part").count().where(F.col("count") > part)
    big = many.select(F.col("conv_id").alias("_conv"), F.col("part").alias("_part"))
    if big.isEmpty():  # no part has repeated or missing numbers beyond its size
        return one.withColumn("slice", F.lit(0).cast("long"))
    met = F.col("conv_id").eqNullSafe(F.col("_conv")) & (F.col("part") == F.col("_part"))
    placed = numbered(one.join(big, met, "left_semi"), "conv_id", "part", "turn", "role", "text", name="place")
    first = placed.groupBy(F.col("conv_id").alias("_conv"), F.col("part").alias("_part")).agg(F.min("place").alias("first"))
    cut_up = placed.join(first, met).withColumn("slice", F.floor((F.col("place") - F.col("first")) / part))
    return one.join(big, met, "left_anti").withColumn("slice", F.lit(0).cast("long")).unionByName(cut_up.select(*one.columns, "slice"))


def rotate(turns: DataFrame, part: int = PART, context: tuple[str, ...] = CONTEXT) -> DataFrame:
    """(conv_id, part, slice, speaker, n_turns, n_trained, text, mask).

    ``mask`` lists the text's pieces in order as flag:length in characters; flag 1 carries loss."""
    one = _sliced(turns, part)
    speakers = one.where(F.col("role").isNull() | ~F.col("role").isin(*context)).select(F.col("conv_id").alias("_conv"), F.col("role").alias("speaker")).distinct()
    parts = one.groupBy("conv_id", "part", "slice").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    met = parts.join(speakers, F.col("conv_id").eqNullSafe(F.col("_conv")))
    mine = lambda t: t["role"].eqNullSafe(F.col("speaker"))

    def head(t):
        user = F.when(t["role"].isNull(), "<|user|>\n").otherwise(F.concat(F.lit("<|user name="), t["role"], F.lit("|>\n")))
        return F.when(mine(t), "<|assistant|>\n").when(t["role"].isin(*context), F.concat(F.lit("<|"), t["role"], F.lit("|>\n"))).otherwise(user)

    end = F.lit("<|end|>\n")
    text = F.array_join(F.transform("turns", lambda t: F.concat(head(t), t["text"], end)), "")
    flag = lambda t: F.when(mine(t), "1:").otherwise("0:")
    mask = F.array_join(F.transform("turns", lambda t: F.concat(F.lit("0:"), F.length(head(t)), F.lit(","), flag(t), F.length(F.concat(t["text"], end)))), ",")
    trained = F.size(F.filter("turns", mine)).cast("long")
    return met.select("conv_id", "part", "slice", "speaker", F.size("turns").cast("long").alias("n_turns"), trained.alias("n_trained"), text.alias("text"), mask.alias("mask"))
