import numpy as np
from pyspark.sql import functions as F

from lanecodec import tasks
from lanecodec.codec import Codec


def test_rows_of_tasks_and_baselines(spark):
    df = spark.range(0, 4000, 1, 2).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), (F.col("id") % 9).alias("value")).cache()
    rows = []
    for task in tasks.TASKS:
        for engine in ("vector", "scalar"):
            rows.append(tasks.run_baseline(task, engine, df, 1))
            rows.append(tasks.run_task(task, Codec("shared_gamma"), engine, df, 1000, 1))
    coded = [r for r in rows if r["codec"] != "none"]
    assert {r["n"] for r in rows} == {4000} and len({r["stored_bits"] for r in coded}) == 1 and coded[0]["stored_bits"] < 32 * 4000
    assert all(r["seconds"] > 0 and r["mb_per_s"] > 0 for r in rows)
    ratios = tasks.speedups(rows)
    assert len(ratios) == 3 and all(r["vector_over_scalar"] > 0 and r["vector_over_plain"] > 0 for r in ratios)


def test_kernels_beat_their_scalar_versions():
    x = np.random.default_rng(0).integers(0, 1000, 20_000)
    for codec in (Codec("lane_byte_trim"), Codec("shared_gamma"), Codec("elias_gamma", transform="plus_one")):
        for task in tasks.TASKS:
            assert tasks.kernel_bandwidth(task, codec, "vector", x, repeats=1) > tasks.kernel_bandwidth(task, codec, "scalar", x[:5000], repeats=1)
