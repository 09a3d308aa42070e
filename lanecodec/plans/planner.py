"""Choosing codecs, pruning chunks and queries over compressed columns.

Nulls count in no cost, group or sum; an empty table gives no rows; repeated positions in a column are an error of its encoding.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from ..codec import Codec
from ..functions.bits import eff_bits, eff_bytes, value_bits
from ..operators.chunkstore import CHUNK_VALUES, DECODED, decode_chunk, encode
from ..operators.cost import block_bits_of
from ..operators.order import with_blocks
from ..storage import materialize
from ..synth import mixed

#: A code that decodes value by value must be this much smaller to win.
DECODE_PENALTY = 1.1


def sampled_blocks(rows: DataFrame, mod: int) -> DataFrame:
    """Every mod-th block by a hash that any SQL engine can compute; whole blocks, as prefixes depend on neighbours."""
    return rows if mod <= 1 else rows.where(F.pmod(mixed(F.pmod("block_id", F.lit(2**32))), F.lit(mod)) == 0)


def costs(df: DataFrame, ks: Sequence[int] = (1, 2, 4, 8), sample_mod: int = 1) -> DataFrame:
    """(seq_id, n, elias, trim, most, shared_gamma_<k> .., shared_gamma0_<k> ..): bits of all candidates in one pass.

    Blocks of the smaller ks nest in those of the largest, so ks divide it. Tail blocks are filled up for shared prefixes, not
    for byte codes; most is the largest number of effective bytes. Nulls are left out (``order.compact_nulls`` for their chunks).
    """
    top = max(ks)
    if any(top % k for k in ks):
        raise ValueError("ks must divide the largest one")
    rows = sampled_blocks(with_blocks(df.where(F.col("value").isNotNull()), top), sample_mod)
    value = F.col("value")
    plus_one = Codec("elias_gamma", transform="plus_one")
    parts = [F.count(F.lit(1)).alias("n"), F.sum(eff_bytes(value)).alias("kept"), F.max(eff_bytes(value)).alias("most"), F.sum(value_bits(value, plus_one)).alias("elias")]
    parts += [F.sum((eff_bits(value) * 2).cast("long")).alias("one"), F.sum((eff_bits(value, 0) * 2 + 1).cast("long")).alias("one0")]
    wide = [k for k in ks if k > 1]
    for k in wide:
        for i in range(top // k):
            inside = (F.col("lane") >= i * k) & (F.col("lane") < (i + 1) * k)
            parts.append(F.bit_or(F.when(inside, value)).alias(f"or_{k}_{i}"))
    blocks = rows.groupBy("seq_id", "block_id").agg(*parts)
    out = [F.sum("n").alias("n"), F.sum("elias").alias("elias"), F.sum(F.col("kept") * 8 + F.col("n") * 2).alias("trim"), F.max("most").alias("most")]
    if 1 in ks:
        out += [F.sum("one").alias("shared_gamma_1"), F.sum("one0").alias("shared_gamma0_1")]
    for k in wide:
        for name in ("shared_gamma", "shared_gamma0"):
            codec, bits = Codec(name, k=k), F.lit(0).cast("long")
            for i in range(top // k):
                held = F.col(f"or_{k}_{i}")
                bits = bits + F.when(held.isNotNull(), block_bits_of(codec, held, F.lit(k), F.lit(k))).otherwise(F.lit(0).cast("long"))
            out.append(F.sum(bits).alias(f"{name}_{k}"))
    return blocks.groupBy("seq_id").agg(*out)


def report(df: DataFrame, ks: Sequence[int] = (1, 2, 4, 8, 16)) -> DataFrame:
    """(codec, k, seq_id, n, bits, ratio) of plain, byte_trim, elias_gamma over x + 1 and the shared prefixes of each k, in one pass."""
    offers = [("plain", 4, F.col("n") * 32), ("byte_trim", 4, F.col("trim")), ("elias_gamma", 4, F.col("elias"))]
    offers += [(name, k, F.col(f"{name}_{k}")) for name in ("shared_gamma", "shared_gamma0") for k in ks]
    each = F.explode(F.array(*[F.struct(F.lit(c).alias("codec"), F.lit(k).alias("k"), bits.cast("long").alias("bits")) for c, k, bits in offers]))
    rows = costs(df, ks).select("seq_id", "n", each.alias("o"))
    return rows.select("o.codec", "o.k", "seq_id", "n", "o.bits", (F.col("o.bits") / (F.col("n") * F.lit(32.0))).alias("ratio"))


def choose_codec(df: DataFrame, sample_mod: int = 1, ks: Sequence[int] = (1, 2, 4, 8), penalty: float = DECODE_PENALTY) -> DataFrame:
    """(seq_id, codec, k, est_bits, ratio): the candidate of least estimated bits per sequence; plain unless a ratio is below 1.

    Candidates are those of ``costs`` with fixed_bytes and plain; ties go to the first, and codes whose decoding takes many
    values at once stand before the one that can't. sample_mod looks at every so many-th block.
    """
    sums = costs(df, ks, sample_mod)
    offers = [("lane_byte_trim", 4, F.col("trim"), 1.0)]
    offers += [(name, k, F.col(f"{name}_{k}"), 1.0) for name in ("shared_gamma", "shared_gamma0") for k in ks]
    offers += [("fixed_bytes", 1, F.col("n") * F.col("most") * 8, 1.0), ("plain", 1, F.col("n") * 32, 1.0), ("elias_gamma", 1, F.col("elias"), penalty)]
    best = F.array_min(
        F.array(
            *[
                F.struct((bits * F.lit(p)).cast("double").alias("weighed"), F.lit(rank).alias("rank"), F.lit(name).alias("codec"), F.lit(k).alias("k"), bits.cast("long").alias("bits"))
                for rank, (name, k, bits, p) in enumerate(offers)
            ]
        )
    )
    picked = sums.select("seq_id", "n", best.alias("b"))
    ratio = F.col("b.bits") / (F.col("n") * F.lit(32.0))
    return picked.select("seq_id", F.col("b.codec").alias("codec"), F.col("b.k").alias("k"), F.col("b.bits").alias("est_bits"), ratio.alias("ratio"))


def chunk_filter(low: int | None = None, high: int | None = None) -> Column:
    """What a range of values says about chunks; it is pushed down to the scan of a chunk table."""
    out = F.lit(True)
    if low is not None:
        out = out & (F.col("max_value") >= low)
    if high is not None:
        out = out & (F.col("min_value") <= high)
    return out


def metadata_only(chunks: DataFrame) -> DataFrame:
    """(seq_id, n, min_value, max_value) from the chunk rows alone; never used where decoding is to be measured."""
    n = F.sum(F.col("n").cast("long") - F.col("null_count"))
    return chunks.groupBy("seq_id").agg(n.alias("n"), F.min("min_value").alias("min_value"), F.max("max_value").alias("max_value"))


class CompressedTable:
    """Columns of one table as chunk rows that share positions, with range filters and grouped sums run on the chunks."""

    def __init__(self, chunks: DataFrame, columns: Sequence[str], ranges: dict | None = None, keys: Sequence[str] = ()):
        self.chunks, self.columns, self.ranges, self.keys = chunks, tuple(columns), dict(ranges or {}), tuple(keys)

    @classmethod
    def from_df(cls, df: DataFrame, columns: Sequence[str], codecs: dict[str, Codec] | Codec, chunk_values: int = CHUNK_VALUES) -> "CompressedTable":
        """df has pos and the columns, non-negative integers. The chunks are written once, as filters and sums read them several times."""
        out = None
        for c in columns:
            codec = codecs if isinstance(codecs, Codec) else codecs[c]
            part = encode(df.select(F.lit(c).alias("seq_id"), "pos", F.col(c).alias("value")), codec, chunk_values=chunk_values)
            out = part if out is None else out.unionByName(part)
        return cls(materialize(out), columns)

    def where(self, column: str, low: int | None = None, high: int | None = None) -> "CompressedTable":
        return CompressedTable(self.chunks, self.columns, self.ranges | {column: (low, high)}, self.keys)

    def group_by(self, *keys: str) -> "CompressedTable":
        return CompressedTable(self.chunks, self.columns, self.ranges, keys)

    def pruned(self) -> DataFrame:
        """The chunks of the columns in use, without the stretches in which some range has no chunk: by the extremes of its column."""
        rows = self.chunks
        for c, (low, high) in self.ranges.items():
            hit = self.chunks.where(F.col("seq_id") == c).where(chunk_filter(low, high)).select("chunk_id")
            rows = rows.join(hit, "chunk_id", "left_semi")
        return rows

    def sum(self, column: str) -> DataFrame:
        """(keys.., n, total): the columns' chunks of one stretch are decoded together and leave one row per group."""
        used = tuple(dict.fromkeys([column, *self.keys, *self.ranges]))
        keys, ranges, order = self.keys, self.ranges, sorted(used)
        rows = self.pruned().where(F.col("seq_id").isin(*used))
        stretches = rows.groupBy("chunk_id").agg(F.array_sort(F.collect_list(F.struct(*DECODED))).alias("parts"))  # one chunk of each column

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for parts in batch.column(1).to_pylist():
                    data, good = {}, None
                    for row in parts:
                        values, valid = decode_chunk(row)
                        full = np.zeros(row["n"], np.int64)
                        valid = np.ones(row["n"], bool) if valid is None else valid
                        full[valid] = values
                        data[row["seq_id"]] = full
                        good = valid if good is None else good & valid
                    if sorted(data) != order:
                        raise ValueError("a stretch lacks a chunk of some column")
                    for c, (low, high) in ranges.items():
                        good = good & (data[c] >= (0 if low is None else low)) & ((data[c] <= high) if high is not None else True)
                    grid = np.stack([data[c][good] for c in keys], 1) if keys else np.zeros((int(good.sum()), 1), np.int64)
                    value = data[column][good]
                    groups, code = np.unique(grid, axis=0, return_inverse=True)
                    code = code.ravel()
                    n = np.bincount(code, minlength=len(groups))
                    order_ = np.argsort(code, kind="stable")
                    cuts = np.cumsum(n) - n
                    high_ = np.add.reduceat(value[order_] >> 32, cuts) if len(groups) else []
                    low_ = np.add.reduceat(value[order_] & 0xFFFFFFFF, cuts) if len(groups) else []
                    totals = [str((int(a) << 32) + int(b)) for a, b in zip(high_, low_)]
                    cols = [pa.array(groups[:, i] if len(groups) else [], pa.int64()) for i in range(len(keys))]
                    yield pa.RecordBatch.from_arrays([*cols, pa.array(n, pa.int64()), pa.array(totals, pa.string())], names=[*keys, "n", "total"])

        schema = ", ".join([*(f"{c} long" for c in keys), "n long", "total string"])
        parts = stretches.mapInArrow(run, schema)
        return parts.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum(F.col("total").cast("decimal(38,0)")).cast("decimal(38,0)").alias("total"))
