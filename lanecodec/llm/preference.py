"""Preference formatting of pairs of conversations, in DataFrame functions only.

Each pair is gathered by one shuffle into two arrays of turns. Their longest common prefix is rendered once as the prompt;
the rest of each becomes a completion with the spans of its assistant turns, the only ones to be trained on.

Defined results: turns are ordered by turn number (null last), role and text; null texts and roles render as empty and are
equal to each other only; repeated rows are repeated turns; a pair without one of its sides has an empty prompt and an empty
completion on that side, and paired is false; rows without a conversation id belong to no conversation; an empty table
gives no rows; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .common import let, offsets

TRAINED = "assistant"


def render(turn: Column) -> Column:
    """One turn as text; the part after the head is the turn's content and end mark."""
    return F.concat(head(turn), F.coalesce(turn["text"], F.lit("")), F.lit("<|end|>\n"))


def head(turn: Column) -> Column:
    return F.concat(F.lit("<|"), F.coalesce(turn["role"], F.lit("")), F.lit("|>\n"))


def _masked(turns: Column) -> tuple[Column, Column]:
    """(text, spans): the rendered turns, and start:end of what follows the head of each trained turn."""
    text = F.array_join(F.transform(turns, render), "")
    lengths = F.transform(turns, lambda t: F.length(render(t)))

    def spans(starts: Column) -> Column:
        def one(t: Column, i: Column) -> Column:
            at = F.get(starts, i)
            span = F.concat_ws(":", (at + F.length(head(t))).cast("string"), (at + F.length(render(t)) - 1).cast("string"))
            return F.when(F.coalesce(t["role"], F.lit("")) == TRAINED, span).otherwise(F.lit(""))

        return F.array_join(F.filter(F.transform(turns, one), lambda s: s != ""), ",")

    return text, F.when(F.size(turns) > 0, let(offsets(lengths), spans)).otherwise(F.lit(""))


def format_pairs(turns: DataFrame) -> DataFrame:
    """From rows (pair_id, is_chosen, turn, role, text): one row per pair with prompt, chosen, rejected and their spans."""
    turn = F.struct(F.col("turn").isNull().alias("late"), F.col("turn").alias("turn"), F.col("role").alias("role"), F.col("text").alias("text"))
    sides = turns.groupBy("pair_id").agg(
        F.array_sort(F.collect_list(F.when(F.col("is_chosen"), turn))).alias("c"),
        F.array_sort(F.collect_list(F.when(~F.col("is_chosen"), turn))).alias("r"),
    )
    same = lambda x, y: x["role"].eqNullSafe(y["role"]) & x["text"].eqNullSafe(y["text"])
    shorter = F.least(F.size("c"), F.size("r"))
    differs = F.array_position(F.zip_with(F.slice("c", 1, shorter), F.slice("r", 1, shorter), same), F.lit(False)).cast("int")
    sides = sides.withColumn("common", F.when(differs > 0, differs - 1).otherwise(shorter))
    sides = sides.select(
        "pair_id",
        "common",
        ((F.size("c") > 0) & (F.size("r") > 0)).alias("paired"),
        F.slice("c", 1, F.col("common")).alias("p"),
        F.slice("c", F.col("common") + 1, F.size("c")).alias("c"),
        F.slice("r", F.col("common") + 1, F.size("r")).alias("r"),
    )
    chosen, chosen_spans = _masked(F.col("c"))
    rejected, rejected_spans = _masked(F.col("r"))
    return sides.select(
        "pair_id",
        "paired",
        F.col("common").cast("long").alias("n_common_turns"),
        F.array_join(F.transform("p", render), "").alias("prompt"),
        chosen.alias("chosen"),
        chosen_spans.alias("chosen_spans"),
        rejected.alias("rejected"),
        rejected_spans.alias("rejected_spans"),
    )


def pair_by_parity(conversations: DataFrame) -> DataFrame:
    """Conversations 2 i and 2 i + 1 as the chosen and the rejected side of pair i."""
    known = conversations.where(F.col("conv_id").isNotNull())
    return known.select(
        F.shiftright(F.col("conv_id").cast("long"), 1).alias("pair_id"),
        (F.pmod("conv_id", F.lit(2)) == 0).alias("is_chosen"),
        F.col("turn").cast("long").alias("turn"),
        F.col("role").cast("string").alias("role"),
        F.col("text").cast("string").alias("text"),
    )
