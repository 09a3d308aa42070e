"""SQL functions: lengths as expressions that Catalyst inlines, codes as Arrow functions, chunks as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession, types as T
from pyspark.sql.functions import arrow_udf, udtf

from .. import kernels
from ..codec import Codec

EXPRESSIONS = {
    "eff_bits": ("x BIGINT", "INT", "length(bin(x))"),
    "eff_bytes": ("x BIGINT", "INT", "CAST((length(bin(x)) + 7) DIV 8 AS INT)"),
    "lead_zero_bytes": ("x BIGINT", "INT", "CAST(4 - (length(bin(x)) + 7) DIV 8 AS INT)"),
    "byte_trim_bits": ("x BIGINT", "BIGINT", "2 + 8 * ((length(bin(x)) + 7) DIV 8)"),
    "elias_gamma_bits": ("x BIGINT", "BIGINT", "CAST(2 * length(bin(x)) - 1 AS BIGINT)"),
    "shared_gamma_bits": ("top BIGINT, k INT", "BIGINT", "CAST((k + 1) * length(bin(top)) AS BIGINT)"),
    "shared_gamma0_bits": ("top BIGINT, k INT", "BIGINT", "CAST(CASE WHEN top = 0 THEN 1 ELSE (k + 1) * length(bin(top)) + 1 END AS BIGINT)"),
    "zigzag": ("x BIGINT", "BIGINT", "shiftleft(x, 1) ^ shiftright(x, 63)"),
    "unzigzag": ("x BIGINT", "BIGINT", "shiftright(x, 1) ^ -(x & 1)"),
}


def _both(lists: pa.Array, codec: pa.Array) -> Iterator[tuple[list | bytes | None, Codec]]:
    parsed: dict[str, Codec] = {}
    for v, c in zip(lists.to_pylist(), codec.to_pylist()):
        yield v, parsed.setdefault(c, Codec.parse(c)) if c else Codec("shared_gamma")


@arrow_udf(T.BinaryType())
def encode_block(values: pa.Array, codec: pa.Array) -> pa.Array:
    """Payload of an array of values under a codec such as 'shared_gamma(k=4)'; null for null, an error for null elements."""
    out = []
    for v, c in _both(values, codec):
        if v is None:
            out.append(None)
            continue
        x = np.array(v, np.int64)
        kernels.check_domain(x, c)
        out.append(kernels.encode(x.view(np.uint64), c))
    return pa.array(out, pa.binary())


@arrow_udf(T.ArrayType(T.LongType()))
def decode_block(payload: pa.Array, n: pa.Array, codec: pa.Array) -> pa.Array:
    out = []
    for (v, c), m in zip(_both(payload, codec), n.to_pylist()):
        out.append(None if v is None else kernels.decode(v, m, c).tolist())
    return pa.array(out, pa.list_(pa.int64()))


@arrow_udf(T.BinaryType())
def encode_agg(pos: pa.Array, value: pa.Array) -> bytes:
    """Aggregate: the lane_byte_trim payload of a group's values in order of pos; a group must fit a task, so group by chunk."""
    order = np.argsort(pos.to_numpy(zero_copy_only=False), kind="stable")
    codec = Codec("lane_byte_trim")
    x = value.to_numpy(zero_copy_only=False).astype(np.int64)[order]
    kernels.check_domain(x, codec)
    return kernels.encode(x, codec)


@udtf(returnType="pos: bigint, value: bigint")
class DecodeChunk:
    """Rows of one payload for LATERAL joins; convenient, but row by row: bulk reads go through decode()."""

    def eval(self, payload: bytes, n: int, codec: str):
        for i, v in enumerate(kernels.decode(bytes(payload), n, Codec.parse(codec)).tolist()):
            yield i, v


def register_sql(spark: SparkSession) -> None:
    for name, (args, kind, body) in EXPRESSIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udf.register("encode_block", encode_block)
    spark.udf.register("decode_block", decode_block)
    spark.udf.register("encode_agg", encode_agg)
    spark.udtf.register("decode_chunk", DecodeChunk)

