import random

from pyspark.sql import functions as F

from lanecodec.operators.joins import asof_chunk
from lanecodec.operators.order import with_position


def asof(spark, chunks, points):
    c = spark.createDataFrame(chunks, "seq_id string, chunk_id long, first_pos long")
    p = spark.createDataFrame(points, "seq_id string, at long")
    return sorted(map(tuple, asof_chunk(c, p).collect()), key=repr)


def nearest(chunks, points):
    out = []
    for seq, at in points:
        before = [(f, c) for s, c, f in chunks if s is not None and s == seq and f is not None and at is not None and f <= at]
        f, c = max(before, default=(None, None))
        out.append((seq, at, c, f))
    return sorted(out, key=repr)


def test_asof_over_many_partitions(spark):
    rng = random.Random(7)
    chunks = [("hot", i, 10 * i + 5) for i in range(400)] + [(s, i, 50 * i) for s in "ab" for i in range(3)]
    points = [("hot", rng.randrange(4500)) for _ in range(300)] + [(s, rng.randrange(200)) for s in "abz" for _ in range(20)]
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "13")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        assert asof(spark, chunks, points) == nearest(chunks, points)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


def test_asof_of_odd_rows(spark):
    chunks = [("s", 1, 10), ("s", 2, 10), (None, 3, 0), ("s", 4, None)]
    points = [("s", 10), ("s", 10), ("s", 9), ("s", None), (None, 5)]
    assert asof(spark, chunks, points) == nearest(chunks, points)
    assert asof(spark, [], points) == nearest([], points)
    assert asof(spark, chunks, []) == []


def test_positions_within_a_sequence_of_many_partitions(spark):
    df = spark.range(0, 3000, 1, 5).select(F.when(F.col("id") % 10 != 0, F.lit("hot")).when(F.col("id") % 100 != 0, F.lit("rare")).alias("s"), ((F.col("id") * 7919) % 3001).alias("v"))
    got = with_position(df, ["v"], ["s"])
    want = with_position(df, ["v"], ["s"], "window")
    assert got.count() == 3000
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
