"""Sparse bitmaps as run lengths.

A null condition is an unset bit; bits of equal order keys stand in the order of the input's rows, so keys should be unique; an
empty table, or one without set bits, gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..codec import Codec
from .chunkstore import CHUNK_VALUES, encode
from .order import with_position


def bitmap_gaps(df: DataFrame, hit: Column, order_by: str, seq_id: str) -> DataFrame:
    """(seq_id, pos, value): for each set bit in order, the number of bits since the one before it (from the start for the first)."""
    placed = with_position(df.select(order_by, hit.alias("hit")), [order_by]).where("hit").select(F.col("pos").alias("bit"))
    ranked = with_position(placed, ["bit"])
    # Neighbours by an equi-join on the position, so that no window has to hold the whole bitmap.
    before = ranked.select((F.col("pos") + 1).alias("pos"), F.col("bit").alias("before"))
    rows = ranked.join(before, "pos", "left")
    return rows.select(F.lit(seq_id).alias("seq_id"), "pos", (F.col("bit") - F.coalesce("before", F.lit(-1))).alias("value"))


def encode_bitmap(df: DataFrame, hit: Column, order_by: str, seq_id: str, codec: Codec = Codec("shared_gamma"), chunk_values: int = CHUNK_VALUES) -> DataFrame:
    return encode(bitmap_gaps(df, hit, order_by, seq_id), codec, chunk_values=chunk_values)
