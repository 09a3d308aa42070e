"""Code lengths, compression ratios and the model of expected lengths.

Nulls are not coded: costs count values only. Where a sequence has nulls, block costs are those of its chunks after
``order.compact_nulls``. Negative values are outside the domain; repeated positions count as often as they occur; an empty table
gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from ..codec import Codec
from ..functions.bits import eff_bits, eff_bytes, value_bits
from ..kernels import bit_lengths, check_domain
from .order import compact_nulls, with_blocks

#: Low and high potential for compression: Zipf parameters of the byte and the bit codes.
POTENTIAL = {"byte": (0.8, 1.25), "bit": (1.1, 1.75)}


def block_bits_of(codec: Codec, top: Column, n: Column, kept: Column) -> Column:
    """Bits of a block from the OR of its values, their number and the sum of their effective bytes; tail blocks are filled up."""
    k = codec.k
    if codec.name == "lane_byte_trim":
        return ((2 if codec.width == 32 else 3) * k + 8 * (kept + F.lit(k) - n)).cast("long")
    if codec.name == "shared_gamma":
        b = eff_bits(top)
        return (b - 1 + k * b if codec.accounting == "bare" else (k + 1) * b).cast("long")
    if codec.name == "shared_gamma0":
        b = eff_bits(top, 0)
        return ((k + 1) * b + (0 if codec.accounting == "bare" else 1)).cast("long")
    raise ValueError(f"{codec.name} has no blocks")


BLOCK_CODES = ("lane_byte_trim", "shared_gamma", "shared_gamma0")


def block_cost(df: DataFrame, codec: Codec) -> DataFrame:
    """(seq_id, block_id, n, bits) of (seq_id, pos, value); one partial and one final hash aggregation, no sort."""
    blocks = with_blocks(df.where(F.col("value").isNotNull()), codec.k).groupBy("seq_id", "block_id")
    n = F.count(F.lit(1)).alias("n")
    if codec.name not in BLOCK_CODES:
        return blocks.agg(n, F.sum(value_bits(F.col("value"), codec)).alias("bits"))
    rows = blocks.agg(n, F.bit_or("value").alias("top"), F.sum(eff_bytes(F.col("value"))).alias("kept"))
    return rows.select("seq_id", "block_id", "n", block_bits_of(codec, F.col("top"), F.col("n"), F.col("kept")).alias("bits"))


def code_bits(df: DataFrame, codec: Codec) -> DataFrame:
    """(seq_id, n, bits); codes of single values need no blocks and aggregate in one step."""
    if codec.name in BLOCK_CODES:
        return block_cost(df, codec).groupBy("seq_id").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits"))
    known = df.where(F.col("value").isNotNull())
    return known.groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"), F.sum(value_bits(F.col("value"), codec)).alias("bits"))


def compression_ratio(df: DataFrame, codec: Codec, chunk_values: int | None = None) -> DataFrame:
    """(seq_id, codec, n, bits, ratio): compressed bits over the bits of the plain values; with chunk_values, of sequences with nulls."""
    df = df if chunk_values is None else compact_nulls(df, chunk_values)
    plain = F.col("n") * F.lit(float(codec.width))
    return code_bits(df, codec).select("seq_id", F.lit(codec.name).alias("codec"), "n", "bits", (F.col("bits") / plain).alias("ratio"))


def bit_histogram(df: DataFrame) -> DataFrame:
    """(seq_id, bits, n): values by effective bit length, with zero as length 0."""
    return df.groupBy("seq_id", eff_bits(F.col("value"), 0).alias("bits")).agg(F.count(F.lit(1)).alias("n"))


def entropy_bits(df: DataFrame) -> DataFrame:
    """(seq_id, n, entropy): Shannon bits per value under the sequence's own distribution, a bound for codes of single values."""
    counts = df.groupBy("seq_id", "value").agg(F.count(F.lit(1)).alias("c"))
    sums = counts.groupBy("seq_id").agg(F.sum("c").alias("n"), F.sum(F.col("c") * F.log2(F.col("c").cast("double"))).alias("s"))
    return sums.select("seq_id", "n", (F.log2(F.col("n").cast("double")) - F.col("s") / F.col("n")).alias("entropy"))


# ---------------------------------------------------------------- expected lengths under Zipf


def _power_sum(first: int, last: int, z: float) -> float:
    """Sum of r ** -z for first <= r <= last: directly up to 2 ** 16, by the Euler-Maclaurin formula beyond."""
    if last < first:
        return 0.0
    if last <= 1 << 16:
        return float((np.arange(first, last + 1, dtype=float) ** -z).sum())
    if first < 1 << 16:
        return _power_sum(first, (1 << 16) - 1, z) + _power_sum(1 << 16, last, z)
    f = lambda r: float(r) ** -z
    slope = lambda r: -z * float(r) ** (-z - 1)
    area = np.log(last / first) if z == 1 else (float(last) ** (1 - z) - float(first) ** (1 - z)) / (1 - z)
    return area + (f(first) + f(last)) / 2 + (slope(last) - slope(first)) / 12


@lru_cache(maxsize=256)
def class_masses(z: float, base: int = 1, width: int = 32) -> np.ndarray:
    """Probability of each effective bit length 0..width of Zipf ranks 1..2**width - 1; values are ranks for base 1, ranks - 1 for 0."""
    shift = 1 - base
    most = (1 << width) - 1
    sums = [_power_sum(1, shift, z)]
    sums += [_power_sum((1 << (b - 1)) + shift, min((1 << b) - 1 + shift, most), z) for b in range(1, width + 1)]
    return np.array(sums) / sum(sums)


def expected_bits(codec: Codec, z: float, in_order: bool = False, base: int | None = None) -> float:
    """Expected bits per value. in_order: sorted values, so that blocks are of one class. Gamma codes with shared prefixes start at
    value 0 and the others at 1 unless ``base`` says otherwise."""
    if codec.name == "plain":
        return float(codec.width)
    shared = codec.name in ("shared_gamma", "shared_gamma0")
    m = class_masses(z, (0 if shared else 1) if base is None else base)
    b = np.arange(len(m))
    one = np.maximum(b, 1)
    if codec.name in ("byte_trim", "lane_byte_trim"):
        return float((m * (2 + 8 * -(-one // 8))).sum())
    if codec.name == "elias_gamma":
        if m[0]:
            raise ValueError("the gamma code has no codeword for 0")
        return float((m * (2 * b - 1)).sum())
    k = codec.k
    if not in_order:
        reach = np.cumsum(m) ** k
        m = np.diff(reach, prepend=0.0)
    size = (k + 1) * one / k if codec.name == "shared_gamma" else ((k + 1) * b + 1) / k
    return float((m * size).sum())


def break_even(codec: Codec, low: float = 0.0, high: float = 3.0) -> float:
    """Least z at which the expected ratio falls below 1, by bisection."""
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if expected_bits(codec, mid) >= codec.width else (low, mid)
    return high


def class_weights(values: DataFrame, zs: Sequence[float]) -> DataFrame:
    """(z, base, b, w): the weight of each effective bit length under a Zipf law over the rows of a table.

    ``values`` has one column, value; a row's rank is its value + 1 and weighs rank ** -z. Values are coded as they are for base 0 and
    as ranks for base 1. Nulls weigh nothing; a task holds 65 sums for each z and base.
    """
    zs = tuple(map(float, zs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((2, len(zs), 65))
        for batch in batches:
            v = batch.column(0).drop_null().to_numpy()
            check_domain(v, Codec("plain"))
            if not len(v):
                continue
            log, lengths = np.log(v + 1.0), (bit_lengths(v), bit_lengths(v + 1))
            for i, z in enumerate(zs):
                w = np.exp(-z * log)
                for base in (0, 1):
                    sums[base, i] += np.bincount(lengths[base], w, 65)
        base, i, b = np.nonzero(sums)
        columns = [np.array(zs)[i], base.astype(np.int32), b.astype(np.int32), sums[base, i, b]]
        yield pa.RecordBatch.from_arrays(list(map(pa.array, columns)), names=["z", "base", "b", "w"])

    parts = values.select(F.col("value").cast("long")).mapInArrow(run, "z double, base int, b int, w double")
    return parts.groupBy("z", "base", "b").agg(F.sum("w").alias("w"))


def expected_of(weights: DataFrame, codecs: Sequence[Codec]) -> DataFrame:
    """(codec, k, z, in_order, bits, ratio) of ``class_weights``: what ``expected_bits`` computes, for 32-bit codes; windows see lengths, not values."""
    same = Window.partitionBy("z", "base")
    masses = weights.select("z", "base", "b", (F.col("w") / F.sum("w").over(same)).alias("m"))
    masses = masses.withColumn("f", F.sum("m").over(same.orderBy("b")))
    shared = lambda c: c.name in ("shared_gamma", "shared_gamma0")
    codes = F.array(*[F.struct(F.lit(c.name).alias("codec"), F.lit(c.k).alias("k"), F.lit(0 if shared(c) else 1).alias("of")) for c in codecs])
    rows = masses.withColumn("c", F.explode(codes)).where("c.of = base").withColumn("in_order", F.explode(F.array(F.lit(False), F.lit(True))))
    b, m, f, k, codec = F.col("b"), F.col("m"), F.col("f"), F.col("c.k"), F.col("c.codec")
    one = F.greatest(b, F.lit(1))
    largest = F.pow(f, k) - F.pow(F.greatest(f - m, F.lit(0.0)), k)  # the largest of k values has this length
    p = F.when(F.col("in_order") | ~codec.startswith("shared"), m).otherwise(largest)
    size = F.when(codec == "plain", F.lit(32.0)).when(codec == "byte_trim", 2 + 8 * F.ceil(one / 8)).when(codec == "elias_gamma", 2 * b - 1)
    size = size.when(codec == "shared_gamma", (k + 1) * one / k).when(codec == "shared_gamma0", ((k + 1) * b + 1) / k)
    size = F.coalesce(size.cast("double"), F.raise_error(F.concat(F.lit("no expected length of "), codec)).cast("double"))
    bits = rows.groupBy(codec.alias("codec"), k.alias("k"), "z", "in_order").agg(F.sum(p * size).alias("bits"))
    return bits.select("codec", "k", "z", "in_order", "bits", (F.col("bits") / 32).alias("ratio"))


#: Grid of z in hundredths for ``break_even_of``.
GRID = (-200, 300)


def break_even_of(values: DataFrame, codecs: Sequence[Codec]) -> DataFrame:
    """(codec, k, z): least z of the grid at which the expected ratio over the rows of a table falls below 1; null if none.

    Greater z move weight to shorter values, so ratios fall with z: one pass finds the tenth, a second the hundredth.
    """

    def least(steps) -> DataFrame:
        rows = expected_of(class_weights(values, [i / 100 for i in steps]), codecs).where("not in_order")
        return rows.groupBy("codec", "k").agg(F.min(F.when(F.col("ratio") < 1, F.col("z"))).alias("z"))

    tenths = range(GRID[0], GRID[1] + 1, 10)
    found = {round(r.z * 100) for r in least(tenths).collect() if r.z is not None}  # a row for each codec
    fine = {i for t in found for i in range(max(t - 9, GRID[0]), t + 1)}
    return least(sorted(fine or {GRID[1]}))
