"""Joins of chunks with ranges and points of positions, without comparing every pair.

Ranges or points with a null bound or sequence match nothing; empty and inverted ranges match nothing; repeated ranges and
points give repeated rows; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..storage import materialize


def range_join(chunks: DataFrame, ranges: DataFrame, grid: int = 65_536) -> DataFrame:
    """Chunks with the ranges (range_id, seq_id, low, high) of positions that they overlap, high excluded.

    Both sides are dealt to cells of ``grid`` positions and joined on sequence and cell; a pair that shares several cells is
    kept in its first one only. A range or chunk is copied once per cell that it touches.
    """
    cell = lambda low, high: F.explode(F.sequence(F.floor(low / grid), F.floor((high - 1) / grid)))
    last = F.col("first_pos") + F.col("n")
    a = chunks.where("n > 0").withColumn("cell", cell(F.col("first_pos"), last))
    b = ranges.where("high > low").withColumn("cell", cell(F.col("low"), F.col("high")))
    joined = a.join(b, ["seq_id", "cell"]).where((F.col("first_pos") < F.col("high")) & (last > F.col("low")))
    return joined.where(F.col("cell") == F.floor(F.greatest("first_pos", "low") / grid)).drop("cell")


def asof_chunk(chunks: DataFrame, points: DataFrame) -> DataFrame:
    """(seq_id, at, chunk_id, first_pos): for each point the nearest chunk that begins at or before it; null if there is none.

    Chunks and points are range partitioned together, so a hot sequence spreads over tasks. The last chunk is carried forward
    within a partition; across partitions by one row for each partition and sequence. Of chunks that begin at one position the
    last chunk_id counts.
    """
    none = F.lit(None).cast("struct<chunk_id:bigint,first_pos:bigint>")
    begins = chunks.where("seq_id IS NOT NULL AND first_pos IS NOT NULL")
    both = begins.select("seq_id", F.col("first_pos").alias("at"), F.lit(0).alias("_point"), F.struct("chunk_id", "first_pos").alias("_c")).unionByName(
        points.select("seq_id", "at", F.lit(1).alias("_point"), none.alias("_c"))
    )
    keys = ["seq_id", "at", "_point", "_c.chunk_id", "_tie"]
    ranged = both.withColumn("_tie", F.monotonically_increasing_id()).repartitionByRange(*keys).sortWithinPartitions(*keys)
    stamped = materialize(ranged.drop("_tie").withColumn("_row", F.monotonically_increasing_id())).withColumn("_part", F.shiftright("_row", 33))
    within = Window.partitionBy("_part", "seq_id").orderBy("_row").rowsBetween(Window.unboundedPreceding, 0)
    before = Window.partitionBy("seq_id").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    last = F.max_by("_c", F.when(F.col("_c").isNotNull(), F.col("_row")))
    carried = stamped.groupBy("_part", "seq_id").agg(last.alias("_last")).withColumn("_held", F.last("_last", True).over(before))
    carried = carried.select(F.col("_part").alias("_from"), F.col("seq_id").alias("_seq"), "_held")
    found = stamped.withColumn("_near", F.last("_c", True).over(within)).where("_point = 1")
    joined = found.join(carried, (F.col("_part") == F.col("_from")) & F.col("seq_id").eqNullSafe(F.col("_seq")))
    near = F.when(F.col("at").isNotNull(), F.coalesce("_near", "_held"))
    return joined.select("seq_id", "at", near.alias("c")).select("seq_id", "at", "c.chunk_id", "c.first_pos")
