"""Helpers shared by the training-data operators."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..operators.arrays import let, offsets  # noqa: F401  the operators take these from here
from ..storage import materialize  # noqa: F401

#: A word is a run of anything but space and the five ASCII control blanks.
BLANKS = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

#: Rows up to which a joined side may be broadcast; a row of these sides is under 100 bytes.
BROADCAST_ROWS = 200_000


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Batches of at most so many rows, so that what a task makes of one stays small; empty ones pass."""
    for batch in batches:
        for at in range(0, max(batch.num_rows, 1), rows):
            yield batch.slice(at, rows)


def pack(docs: DataFrame) -> Column:
    """All columns as one struct named row, out of the way of names that an operator uses; ``row.*`` brings them back."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")


def join_small(left: DataFrame, small: DataFrame, on, how: str = "left") -> DataFrame:
    """Join a materialized side: broadcast up to BROADCAST_ROWS counted rows, else a shuffle join that AQE splits on skew."""
    if small.count() <= BROADCAST_ROWS:
        small = F.broadcast(small)
    return left.join(small, on, how)


def word_count(text: Column) -> Column:
    """Number of words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")
