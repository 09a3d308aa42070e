"""Tables indexed by the combined mask of a block: byte permutations and payload lengths."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession

#: Permutation entry that writes a zero byte.
ZERO = 0x80
#: Blocks beyond this many mask bits have no table; the kernels compute their lengths instead.
LARGEST = 16


def field_bits(width: int) -> int:
    """Bits of a mask that count the dropped bytes of one value."""
    return 2 if width == 32 else 3


@lru_cache(maxsize=16)
def dropped(k: int, width: int = 32) -> np.ndarray:
    """(masks, k): bytes dropped from each value of the block, first value in the high bits of the mask."""
    bits = field_bits(width)
    if k * bits > LARGEST:
        raise ValueError("the table would be too large; compute lengths from the masks instead")
    masks = np.arange(1 << (k * bits))
    return np.stack([(masks >> (bits * (k - 1 - i))) & ((1 << bits) - 1) for i in range(k)], 1)


@lru_cache(maxsize=16)
def len_lut(k: int, width: int = 32) -> np.ndarray:
    """Payload bytes of a block by mask."""
    return (k * (width // 8) - dropped(k, width).sum(1)).astype(np.int64)


@lru_cache(maxsize=16)
def perm_lut(k: int, width: int = 32, direction: str = "pack") -> np.ndarray:
    """(masks, k * bytes): source byte of each output byte. "pack" moves kept bytes to the front, "unpack" puts zeros back."""
    size = width // 8
    keep = np.arange(size)[None, None, :] >= dropped(k, width)[:, :, None]
    keep = keep.reshape(len(keep), k * size)
    rank = np.cumsum(keep, 1) - 1
    if direction == "unpack":
        return np.where(keep, rank, ZERO).astype(np.uint8)
    out = np.full(keep.shape, ZERO, np.uint8)
    mask, byte = np.nonzero(keep)
    out[mask, rank[mask, byte]] = byte
    return out


def lut_table(spark: SparkSession, k: int = 4, width: int = 32) -> DataFrame:
    """(trim_mask, n_bytes, pack, unpack) for joins; 4 ** k rows, so it can always be broadcast for the k that have tables."""
    rows = zip(len_lut(k, width).tolist(), perm_lut(k, width, "pack").tolist(), perm_lut(k, width, "unpack").tolist())
    return spark.createDataFrame([(m, *r) for m, r in enumerate(rows)], "trim_mask int, n_bytes int, pack array<int>, unpack array<int>")
