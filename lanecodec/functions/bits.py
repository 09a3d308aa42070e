"""Lengths of values as column expressions that stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

from ..codec import Codec


def validate_domain(c: Column, width: int = 32) -> Column:
    """The value, or an error for a negative one or one of more than ``width`` bits; null stays null."""
    c = c.cast("long")
    bad = (c < 0) | (c >= 2**32) if width == 32 else c < 0
    return F.when(bad, F.raise_error(F.concat(F.lit(f"not in the domain of {width} bits: "), c.cast("string"))).cast("long")).otherwise(c)


def eff_bits(c: Column, zero_bits: int = 1) -> Column:
    """Bits of the value without leading zeros; zero counts ``zero_bits``."""
    length = F.length(F.bin(c))
    return length if zero_bits == 1 else F.when(c == 0, F.lit(zero_bits)).otherwise(length)


def eff_bytes(c: Column) -> Column:
    """Bytes left without leading zero bytes, at least one."""
    return F.floor((F.length(F.bin(c)) + 7) / 8).cast("int")


def lead_zero_bytes(c: Column, width: int = 32) -> Column:
    return F.lit(width // 8) - eff_bytes(c)


def clz(c: Column, width: int = 32) -> Column:
    """Leading zero bits."""
    return F.lit(width) - eff_bits(c, 0)


def plus_one(c: Column) -> Column:
    return c + F.lit(1)


def minus_one(c: Column) -> Column:
    return c - F.lit(1)


def zigzag(c: Column) -> Column:
    """Signed to unsigned: 0, -1, 1, -2 become 0, 1, 2, 3."""
    return F.shiftleft(c, 1).bitwiseXOR(F.shiftright(c, 63))


def unzigzag(c: Column) -> Column:
    return F.shiftright(c, 1).bitwiseXOR(-c.bitwiseAND(F.lit(1)))


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def block_bits(values: Column, zero_bits: int = 1) -> Column:
    """Largest effective bit length of an array, from one OR over it."""
    return eff_bits(F.aggregate(values, F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(x)), zero_bits)


def trim_mask(values: Column, width: int = 32) -> Column:
    """Combined mask of an array of values: the counts of dropped bytes, the first value's in the high bits."""
    base = 4 if width == 32 else 8
    return F.aggregate(values, F.lit(0).cast("long"), lambda m, x: m * base + lead_zero_bytes(x, width))


def value_bits(c: Column, codec: Codec) -> Column:
    """Code length of a value under a code that takes values one at a time."""
    if codec.name == "plain":
        return F.lit(codec.width).cast("long")
    if codec.name == "byte_trim":
        return (F.lit(2 if codec.width == 32 else 3) + eff_bytes(c) * 8).cast("long")
    if codec.name == "elias_gamma":
        x = plus_one(c) if codec.transform == "plus_one" else c
        return F.when(x > 0, (eff_bits(x) * 2 - 1).cast("long")).otherwise(F.raise_error(F.lit("the gamma code has no codeword for 0")).cast("long"))
    raise ValueError(f"{codec.name} has no code length of a single value")
