import datetime as dt

from pyspark.sql import functions as F

from lanecodec.codec import Codec
from lanecodec.operators import chunkstore
from lanecodec.streaming import windows


def events(spark, folder, start, hours, first):
    t0 = dt.datetime(2024, 1, 1) + dt.timedelta(hours=start)
    rows = [(first + i, t0 + dt.timedelta(minutes=10 * i), i % 5, "view", float(i), "{}") for i in range(hours * 6)]
    spark.createDataFrame(rows, windows.SCHEMAS["events"]).coalesce(1).write.mode("append").parquet(folder)


def test_late_rows_are_dropped_by_the_watermark(spark, tmp_path):
    folder = str(tmp_path / "in")
    events(spark, folder, 0, 60, 0)
    stream = lambda: windows.window_cost(windows.read_events(spark, folder), Codec("byte_trim"))
    windows.run_available(stream(), str(tmp_path / "out"))
    events(spark, folder, 1, 2, 1000)  # two days late
    events(spark, folder, 100, 1, 2000)
    windows.run_available(stream(), str(tmp_path / "out"))
    rows = {r.start: r.n for r in spark.read.parquet(str(tmp_path / "out" / "out")).collect()}
    assert rows[dt.datetime(2024, 1, 1)] == 144 and rows[dt.datetime(2024, 1, 2)] == 144


def test_chunks_from_a_stream_hold_all_values_in_order(spark, tmp_path):
    folder = str(tmp_path / "in")
    events(spark, folder, 0, 24, 0)
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, windows.ROCKS)
    try:
        for step in (0, 1):
            if step:
                events(spark, folder, 30, 10, 500)
            stream = windows.stream_encode(windows.read_events(spark, folder), Codec("shared_gamma"), chunk_values=16, buckets=2)
            windows.run_available(stream, str(tmp_path / "out"))
    finally:
        spark.conf.set(key, before)
    chunks = spark.read.schema(chunkstore.CHUNK_SCHEMA).parquet(str(tmp_path / "out" / "out"))
    got = chunkstore.decode(chunks).groupBy("seq_id").agg(F.count("pos"), F.countDistinct("pos"), F.sum("value")).collect()
    plain = spark.read.parquet(folder).groupBy((F.col("user_id") % 2).cast("string").alias("b")).agg(F.count("value"), F.sum((F.col("value") * 100).cast("long"))).collect()
    assert {r[0]: (r[1], r[2], r[3]) for r in got} == {r[0]: (r[1], r[1], r[2]) for r in plain}
    assert chunks.agg(F.max("n")).first()[0] == 16
