"""Codewords as text of 0 and 1, to look at and to compare with SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..codec import Codec
from .bits import eff_bits, eff_bytes, lead_zero_bytes, plus_one


def codeword(c: Column, codec: Codec) -> Column:
    """Codeword of one value: the mask and the kept bytes, or the zeros and the effective bits."""
    if codec.name == "byte_trim":
        fields = 2 if codec.width == 32 else 3
        mask = F.lpad(F.bin(lead_zero_bytes(c, codec.width).cast("long")), fields, "0")
        return F.concat(mask, F.lpad(F.bin(c), eff_bytes(c) * 8, F.lit("0")))
    if codec.name == "elias_gamma":
        x = plus_one(c) if codec.transform == "plus_one" else c
        word = F.concat(F.repeat(F.lit("0"), eff_bits(x) - 1), F.bin(x))
        return F.when(x > 0, word).otherwise(F.raise_error(F.lit("the gamma code has no codeword for 0")).cast("string"))
    if codec.name == "plain":
        return F.lpad(F.bin(c), codec.width, "0")
    raise ValueError(f"{codec.name} has no codeword of a single value")


def block_codewords(blocks: DataFrame, codec: Codec) -> DataFrame:
    """(seq_id, block_id, bits, prefix, words) of shared-prefix codes; words are the lanes' fields in order.

    ``blocks`` has seq_id, block_id and values, the block's array filled up with zeros to k.
    """
    zeros = codec.name == "shared_gamma0"
    top = F.aggregate("values", F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(x))
    b = eff_bits(top, 0 if zeros else 1)
    rows = blocks.withColumn("bits", b)
    prefix = F.concat(F.repeat(F.lit("0"), F.col("bits") if zeros else F.col("bits") - 1), F.lit("1"))
    words = F.transform("values", lambda v: F.when(F.col("bits") > 0, F.lpad(F.bin(v), F.col("bits"), F.lit("0"))).otherwise(F.lit("")))
    return rows.select("seq_id", "block_id", "bits", prefix.alias("prefix"), F.array_join(words, " ").alias("words"))
