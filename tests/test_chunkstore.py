import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from lanecodec.codec import Codec
from lanecodec.operators import chunkstore as C
from lanecodec.operators.order import with_position, with_position_in_parts
from lanecodec.queries import QUERIES, sequences, sequences_in_parts


@pytest.fixture(scope="module")
def custkey(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", F.col("o_custkey").alias("value"))
    return with_position(df, ["o_orderkey"]).select(F.lit("custkey").alias("seq_id"), "pos", "value").cache()


CODECS = [
    Codec("plain"), Codec("fixed_bytes"), Codec("byte_trim", mask_batch=4), Codec("lane_byte_trim"), Codec("lane_byte_trim", k=8), Codec("lane_byte_trim", width=64, k=4),
    Codec("elias_gamma", transform="plus_one"), Codec("shared_gamma"), Codec("shared_gamma", k=1), Codec("shared_gamma0", k=2), Codec("shared_gamma", transform="zigzag_gap"),
]


@pytest.mark.parametrize("codec", CODECS, ids=str)
@pytest.mark.parametrize("engine", ["vector", "scalar"])
def test_roundtrip(custkey, codec, engine):
    assert C.verify_roundtrip(custkey, codec, engine, 200).isEmpty()


def test_engines_write_the_same_chunks(custkey):
    for codec in (Codec("lane_byte_trim"), Codec("shared_gamma"), Codec("shared_gamma0", k=8)):
        rows = [sorted(map(tuple, C.encode(custkey, codec, e, 256).collect())) for e in C.ENGINES]
        assert rows[0] == rows[1] == rows[2]


def test_presorted_rows_are_not_shuffled(spark):
    df = spark.range(0, 1000, 1, 3).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), (F.col("id") * 7 % 50).alias("value"))
    chunks = C.encode(df, Codec("shared_gamma"), chunk_values=100, presorted=True)
    assert "Exchange" not in chunks._jdf.queryExecution().executedPlan().toString()
    assert C.decode(chunks).select("pos", "value").exceptAll(df.select("pos", "value")).isEmpty() and C.decode(chunks).count() == 1000


def test_all_zero_chunk_and_partitions_do_not_matter(spark):
    df = spark.range(37).select(F.lit("z").alias("seq_id"), F.col("id").alias("pos"), F.lit(0).cast("long").alias("value"))
    rows = [sorted(map(tuple, C.encode(df.repartition(p), Codec("shared_gamma0"), e, 16).collect())) for p in (1, 5) for e in ("vector", "catalyst")]
    assert all(r == rows[0] for r in rows)


def test_nulls_keep_their_places(custkey):
    df = custkey.withColumn("value", F.when(F.col("pos") % 7 == 0, None).otherwise(F.col("value")))
    assert C.verify_roundtrip(df, Codec("shared_gamma"), chunk_values=100).isEmpty()
    assert C.encode(df, Codec("shared_gamma")).agg(F.sum("null_count")).first()[0] == df.where("value is null").count()
    nothing = custkey.withColumn("value", F.lit(None).cast("long"))
    assert C.verify_roundtrip(nothing, Codec("shared_gamma")).isEmpty()


def test_sum_slice_and_pruning(custkey):
    chunks = C.encode(custkey, Codec("shared_gamma"), chunk_values=128).cache()
    plain = custkey.agg(F.sum("value")).first()[0]
    assert [int(r.total) for r in C.sum_encoded(chunks).collect()] == [plain]
    low = custkey.where("value between 20 and 40").agg(F.sum("value"), F.count("value")).first()
    got = C.sum_encoded(chunks, low=20, high=40).first()
    assert (int(got.total), got.n) == tuple(low)
    part = C.decode(chunks, positions=(130, 300))
    assert part.exceptAll(custkey.where("pos >= 130 and pos < 300")).isEmpty() and part.count() == 170


def test_bad_input_and_corruption_are_errors(spark, custkey):
    for bad in (-1, 2**32):
        with pytest.raises(Exception, match="0..4294967295"):
            C.encode(spark.createDataFrame([("s", 0, bad)], "seq_id string, pos long, value long"), Codec("shared_gamma")).collect()
    with pytest.raises(Exception, match="gaps"):
        C.encode(spark.createDataFrame([("s", 0, 1), ("s", 2, 1)], "seq_id string, pos long, value long"), Codec("plain")).collect()
    broken = C.encode(custkey, Codec("lane_byte_trim")).withColumn("payload", F.expr("substring(payload, 1, 20)"))
    with pytest.raises(Exception, match="checksum"):
        C.decode(broken).collect()


def test_large_sums_are_exact(spark):
    df = spark.range(100_000).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), F.lit(2**62).alias("value"))
    got = C.sum_encoded(C.encode(df, Codec("lane_byte_trim", width=64))).first()
    assert int(got.total) == 2**62 * 100_000


def test_positions_two_pass_equal_window(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("value"))
    keys = ["l_orderkey", "l_linenumber", "value"]
    a, b = (with_position(df, keys, method=m).select("pos", "value") for m in ("two_pass", "window"))
    assert a.exceptAll(b).isEmpty() and a.count() == df.count()
    a, b = (with_position(df, ["value"], ["l_linenumber"], m).select("l_linenumber", "pos", "value") for m in ("two_pass", "window"))
    assert a.exceptAll(b).isEmpty()
    tied = spark.range(1000).select(F.lit(1).alias("value"))
    assert with_position(tied, ["value"]).select("pos").distinct().count() == 1000


def _numbers(spark, n):
    return spark.range(0, n, 1, 4).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), (F.col("id") * 7919 % 900_000).alias("value"))


def _decoded_in_time(spark, codec):
    df = _numbers(spark, 20_000)
    chunks = C.encode(df, codec, chunk_values=16_384).localCheckpoint()
    began = time.monotonic()
    back = C.decode(chunks, "catalyst").localCheckpoint()
    assert time.monotonic() - began < 60  # the text of a chunk was made anew for every value: hours
    assert back.exceptAll(df).isEmpty() and back.count() == 20_000


def test_catalyst_decodes_long_chunks_of_shared_gamma(spark):
    _decoded_in_time(spark, Codec("shared_gamma"))


def test_catalyst_decodes_long_chunks_of_shared_gamma0(spark):
    _decoded_in_time(spark, Codec("shared_gamma0"))


def test_catalyst_takes_values_in_generated_code(spark):
    rows = C.decode(C.encode(_numbers(spark, 1000), Codec("shared_gamma0"), chunk_values=256).localCheckpoint(), "catalyst")
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"\*\(\d+\) Generate explode", plan)  # every value came with a copy of its chunk's arrays


def test_placed_sequences_are_not_dealt_out_again(spark, sf_dir):
    rows = sequences(spark, sf_dir, ("custkey", "turn", "toxic"))
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and "BroadcastHashJoin" in plan
    chunks = C.encode(rows, Codec("shared_gamma0"), chunk_values=256, presorted=True)
    assert C.decode(chunks, "catalyst").exceptAll(rows).isEmpty() and chunks.agg(F.sum("n")).first()[0] == rows.count()


def test_positions_of_few_sequences_with_some_columns(spark):
    df = spark.range(0, 5000, 1, 7).select((F.col("id") % 3).alias("s"), (F.col("id") * 7919 % 1000).alias("v"), F.col("id").alias("other"))
    df = df.withColumn("s", F.when(F.col("s") > 0, F.col("s")))  # a null sequence too
    want = with_position(df, ["v"], ["s"], "window", keep=["v"])
    got = with_position(df, ["v"], ["s"], keep=["v"], few_sequences=True)
    assert got.columns == want.columns == ["v", "pos"]
    assert got.exceptAll(want).isEmpty() and got.count() == 5000


def _encoded_in_time(spark, codec):
    df = _numbers(spark, 65_541)
    began = time.monotonic()
    rows = sorted(map(tuple, C.encode(df, codec, "catalyst", 65_536).collect()))
    assert time.monotonic() - began < 60  # places in a chunk's text were searched from its start
    assert rows == sorted(map(tuple, C.encode(df, codec, "vector", 65_536).collect()))


def test_catalyst_encodes_long_chunks_of_shared_gamma(spark):
    _encoded_in_time(spark, Codec("shared_gamma"))


def test_catalyst_rejects_nulls_and_gaps(spark):
    for rows, message in (([("s", 0, None)], "no nulls"), ([("s", 0, 1), ("s", 2, 1)], "gaps"), ([("s", 0, 1), ("s", 0, 1)], "gaps")):
        with pytest.raises(Exception, match=message):
            C.encode(spark.createDataFrame(rows, "seq_id string, pos long, value long"), Codec("shared_gamma"), "catalyst").collect()


def test_catalyst_encodes_long_chunks_of_shared_gamma0(spark):
    _encoded_in_time(spark, Codec("shared_gamma0"))


def _summed_in_time(spark, codec):
    df = _numbers(spark, 20_000)
    began = time.monotonic()
    got = C.sum_encoded(C.encode(df, codec, "catalyst", 16_384), "catalyst").first()
    assert time.monotonic() - began < 60
    assert (got.n, int(got.total)) == tuple(df.agg(F.count("value"), F.sum("value")).first())


def test_catalyst_sums_long_chunks_of_shared_gamma(spark):
    _summed_in_time(spark, Codec("shared_gamma"))


def test_catalyst_sums_long_chunks_of_shared_gamma0(spark):
    _summed_in_time(spark, Codec("shared_gamma0"))


def test_catalyst_encodes_long_chunks_of_elias_gamma(spark):
    _encoded_in_time(spark, Codec("elias_gamma", transform="plus_one"))


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_catalyst_gathers_chunks_as_numbers(spark):
    chunks = C.encode(_numbers(spark, 1000), Codec("shared_gamma0"), "catalyst", 256)
    assert "collect_list(" in _plan(chunks) and "collect_list(struct" not in _plan(chunks)


def test_catalyst_sums_large_values_without_decimals(spark):
    df = spark.range(0, 70_000, 1, 4).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), F.lit(2**32 - 1).alias("value"))
    sums = C.sum_encoded(C.encode(df, Codec("shared_gamma"), "catalyst", 4096), "catalyst")
    assert "as decimal(20,0)" not in _plan(sums)
    assert [tuple(r) for r in sums.collect()] == [("s", 70_000, 70_000 * (2**32 - 1))]


def test_catalyst_sum_of_shared_gamma0_is_put_together_in_few_calls(spark, monkeypatch):
    from py4j.clientserver import ClientServerConnection

    calls, send = [], ClientServerConnection.send_command
    monkeypatch.setattr(ClientServerConnection, "send_command", lambda self, command: calls.append(1) or send(self, command))
    C.sum_encoded(C.encode(_numbers(spark, 10), Codec("shared_gamma0"), "catalyst", 256), "catalyst")
    assert 0 < len(calls) < 4000  # each column function is many calls to the JVM, which took seconds


def test_catalyst_elias_gamma_checks_zeros_once_a_chunk(spark):
    plan = _plan(C.encode(_numbers(spark, 10), Codec("elias_gamma", transform="plus_one"), "catalyst", 256))
    assert "no codeword" not in plan  # of x + 1 no value can be 0
    with pytest.raises(Exception, match="no codeword for 0"):
        C.encode(_numbers(spark, 10), Codec("elias_gamma"), "catalyst", 256).collect()


@pytest.mark.parametrize("uneven", [False, True])
def test_positions_in_parts(spark, uneven):
    df = spark.range(0, 6000, 1, 7).select(F.when(F.col("id") < 50, 2).when(F.col("id") < 60, 0).otherwise(1).alias("s"), (F.col("id") * 7919 % 5000).alias("k"), "id")
    df = df.withColumn("k", F.when(F.lit(uneven) & (F.col("k") > 3), 2**62).when((F.col("k") % 50 == 0) | (F.col("s") == 0), None).otherwise(F.col("k") - 2500))  # keys below 0, null keys, a sequence of null keys only
    want = with_position(df, ["k", "id"], ["s"], "window", keep=["s", "id"])
    got = with_position_in_parts(df, ["k", "id"], "s", ["s", "id"], 256).withColumn("_in", F.spark_partition_id()).localCheckpoint()
    assert got.drop("part", "_in").exceptAll(want).isEmpty() and got.count() == 6000
    parts = got.groupBy("part").agg(F.countDistinct("_in", "s"), F.count("s"), F.max("pos") - F.min("pos") + 1).collect()
    assert len(parts) == 1 if uneven else len(parts) > 20 and all(p[1] == 1 and p[2] == p[3] <= 4 * 256 for p in parts)
    assert with_position_in_parts(df.where("id < 0"), ["k", "id"], "s", ["s", "id"]).isEmpty()


def test_parts_are_encoded_where_they_lie(spark, sf_dir):
    rows = sequences_in_parts(spark, sf_dir, ("custkey", "turn", "toxic"))
    for codec in (Codec("elias_gamma", transform="plus_one"), Codec("shared_gamma0")):
        chunks = C.encode(rows, codec, "catalyst", 256, part="part")
        assert "hashpartitioning" not in _plan(chunks)
        assert C.decode(chunks).exceptAll(rows.drop("part")).isEmpty() and chunks.agg(F.sum("n")).first()[0] == rows.count()
        # Parts of several chunks, cut inside a chunk: the same values, extremes and bytes as the kernel's.
        cut = _numbers(spark, 40_000).withColumn("part", F.expr("pos div 20011"))
        for values in (64, 32_768):
            mine, theirs = (C.encode(x, codec, e, values, **more).where(f"pmod(first_pos, {values}) = 0 and n = {values}") for x, e, more in ((cut, "catalyst", {"part": "part"}), (cut, "vector", {})))
            whole = mine.count()
            assert mine.exceptAll(theirs).isEmpty() and whole >= 40_000 // values - 1
            assert C.decode(C.encode(cut, codec, "catalyst", values, part="part")).exceptAll(_numbers(spark, 40_000)).isEmpty()
    with pytest.raises(Exception, match="gaps"):
        C.encode(cut.where("pos <> 300"), codec, "catalyst", 64, part="part").collect()
    with pytest.raises(ValueError, match="catalyst"):
        C.encode(cut, codec, "vector", 64, part="part")


@pytest.mark.parametrize("name", ["encode_catalyst_elias_gamma", "sum_catalyst_shared_gamma0"])
def test_catalyst_queries_write_no_copy_of_the_sequences(spark, sf_dir, name):
    plan = _plan(QUERIES[name](spark, sf_dir))
    assert "ExistingRDD" not in plan and plan.count("Exchange") == 1 + name.startswith("sum")  # rows were written, read twice and dealt out again


def test_short_chunks_of_elias_gamma_are_followed_side_by_side(monkeypatch):
    rng = np.random.default_rng(3)
    codec = Codec("elias_gamma", transform="plus_one")
    values = [rng.integers(0, 2 ** int(rng.integers(1, 33)), int(rng.integers(0, 80))) for _ in range(60)] + [np.array([0, 2**32 - 1]), np.zeros(0, np.int64)]
    rows = [dict(zip(C._ARROW.names, C.encode_chunk("s", i, 0, v, None, codec))) for i, v in enumerate(values)]
    want = [C.decode_chunk(row)[0] for row in rows]
    monkeypatch.setattr(C.kernels, "_elias_decode", None)  # one chunk after the other, a step of Python a value
    assert all(np.array_equal(a, b) and np.array_equal(a, v) for (a, _), b, v in zip(C.decode_many(rows), want, values))
    for bad in ([b"", b"\0"], [b"\x20", b"\x80"]):
        with pytest.raises(ValueError, match="inside a codeword"):
            C.kernels.elias_decode_many(bad, [1, 2])
