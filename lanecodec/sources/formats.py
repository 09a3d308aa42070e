"""Chunk tables in ORC, JSON lines and CSV, besides Parquet.

JSON holds binary columns as base 64, as Spark writes them. CSV has no binary columns and doesn't tell empty texts from nulls, so
there binary columns are put as "b" and base 64, and seq_id as "b" and its text. Null columns stay null, an empty seq_id stays empty, and an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators.chunkstore import CHUNK_SCHEMA

FORMATS = ("parquet", "orc", "json", "csv")
_BINARY = ("payload", "nulls")
#: Breaks within seq_id need multiLine; base 64 is written without any.
_CSV = {"multiLine": True, "escape": '"', "ignoreLeadingWhiteSpace": False, "ignoreTrailingWhiteSpace": False}


def _checked(fmt: str) -> str:
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {', '.join(FORMATS)}, not {fmt!r}")
    return fmt


def save_chunks(chunks: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Writes chunk rows where they are, one file a partition."""
    writer = chunks
    if _checked(fmt) == "csv":
        writer = chunks.withColumns({c: F.concat(F.lit("b"), F.translate(F.base64(c), "\r\n", "")) for c in _BINARY} | {"seq_id": F.concat(F.lit("b"), "seq_id")})
    writer.write.format(fmt).options(**(_CSV if fmt == "csv" else {})).mode(mode).save(path)


def load_chunks(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Chunk rows as they were saved; filters on extremes are pushed down to Parquet and ORC."""
    if _checked(fmt) != "csv":
        return spark.read.schema(CHUNK_SCHEMA).format(fmt).load(path)
    text = CHUNK_SCHEMA.replace(" binary", " string")
    rows = spark.read.schema(text).format("csv").options(**_CSV).load(path)
    return rows.withColumns({c: F.unbase64(F.expr(f"substring({c}, 2)")) for c in _BINARY} | {"seq_id": F.expr("substring(seq_id, 2)")})
