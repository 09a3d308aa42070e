"""Zipf-distributed sequences: by integer arithmetic only, or by exact sampling."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .operators.cost import class_masses

_MULTIPLIER = 73244475
_SECOND_SEED = 1 << 24
_SEEDED = 4096


def thresholds(z: float, width: int = 32) -> list[int]:
    """Cumulative class probabilities of effective bit lengths 1..width as 32-bit fractions."""
    cumulative = np.cumsum(class_masses(z, 1, width)[1:])
    return [min(int(np.floor(c * 2**32 + 0.5)), 2**32) for c in cumulative[:-1]] + [2**32]


def mixed(x: Column) -> Column:
    """A 32-bit mixer of non-negative longs below 2 ** 32; products stay below 2 ** 63."""
    for _ in range(2):
        x = F.pmod(x.bitwiseXOR(F.shiftright(x, 16)) * F.lit(_MULTIPLIER), F.lit(2**32))
    return x.bitwiseXOR(F.shiftright(x, 16))


def dyadic_rank(number: Column, z: float, seed: int = 0) -> Column:
    """Zipf rank for a row number: the bit length from one mixed number, the bits below the top one from another."""
    u = mixed(F.pmod(number + F.lit(seed + 1), F.lit(2**32)))
    w = mixed(F.pmod(number + F.lit(seed + 1 + _SECOND_SEED), F.lit(2**32)))
    steps = [F.when(u >= t, F.lit(1)).otherwise(F.lit(0)) for t in thresholds(z)[:-1]]
    low = steps[0]
    for s in steps[1:]:
        low = low + s
    span = F.pow(F.lit(2.0), low).cast("long")
    return span + F.pmod(w, span)


def zipf(spark: SparkSession, n: int, z: float, seed: int = 0, base: int = 1, method: str = "dyadic", partitions: int | None = None) -> DataFrame:
    """(pos, value): n values; base 1 gives ranks, base 0 ranks - 1.

    "dyadic" is exact in the bit lengths, which decide all code sizes, and the same in any SQL engine. "exact" samples true Zipf
    ranks by inverting a rejection envelope, every _SEEDED positions from a seed of their own, whatever the partitions.
    """
    rows = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    shift = 1 - base
    if method == "dyadic":
        return rows.select(F.col("id").alias("pos"), (dyadic_rank(F.col("id"), z, seed) - shift).alias("value"))
    if method != "exact":
        raise ValueError("method must be dyadic or exact")

    def sample(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pos = batch.column(0).to_numpy()
            out = np.zeros(len(pos), np.int64)
            for block in np.unique(pos // _SEEDED):
                own = pos // _SEEDED == block
                out[own] = exact_ranks(z, _SEEDED, np.random.default_rng([seed, int(block)]))[pos[own] % _SEEDED]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out - shift, pa.int64())], names=["pos", "value"])

    return rows.select(F.col("id").alias("pos")).mapInArrow(sample, "pos long, value long")


def exact_ranks(z: float, n: int, rng: np.random.Generator, most: int = 2**32 - 1) -> np.ndarray:
    """Zipf ranks in 1..most by rejection from the integral of x ** -z over unit intervals around the ranks."""
    area = (lambda x: np.log(x)) if z == 1 else (lambda x: (x ** (1 - z) - 1) / (1 - z))
    inverse = (lambda y: np.exp(y)) if z == 1 else (lambda y: (1 + y * (1 - z)) ** (1 / (1 - z)))
    low, high = area(1.5) - 1.0, area(most + 0.5)
    out = np.empty(0, np.int64)
    while len(out) < n:
        y = rng.uniform(low, high, max(1024, 2 * (n - len(out))))
        x = inverse(y)
        r = np.clip(np.floor(x + 0.5), 1, most)
        keep = y >= area(r + 0.5) - r**-z
        out = np.concatenate([out, r[keep].astype(np.int64)])
    return out[:n]
