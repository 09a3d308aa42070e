import pytest
from pyspark.sql import functions as F

from lanecodec.codec import Codec
from lanecodec.operators import chunkstore, cost
from lanecodec.plans.planner import CompressedTable, chunk_filter, choose_codec
from lanecodec.sources.tables import SCHEMAS, load


def plan(df) -> str:
    df.sparkSession.conf.set("spark.sql.maxMetadataStringLength", "2000")
    return df._jdf.queryExecution().executedPlan().toString()


def numbers(spark, n=20_000):
    return spark.range(n).select(F.lit("s").alias("seq_id"), F.col("id").alias("pos"), (F.col("id") % 1000).alias("value"))


def test_schemas_are_those_of_the_files(spark, sf_dir):
    for table in SCHEMAS:
        assert load(spark, sf_dir, table).schema.simpleString() == spark.read.parquet(f"{sf_dir}/{table}.parquet").schema.simpleString()


def test_zone_map_predicate_reaches_the_scan(spark, tmp_path):
    chunkstore.encode(numbers(spark), Codec("shared_gamma"), chunk_values=500).write.parquet(str(tmp_path / "chunks"))
    chunks = spark.read.schema(chunkstore.CHUNK_SCHEMA).parquet(str(tmp_path / "chunks"))
    got = plan(chunkstore.decode(chunks.where(chunk_filter(10, 20))))
    assert "GreaterThanOrEqual(max_value,10)" in got and "LessThanOrEqual(min_value,20)" in got and "Exchange" not in got
    got = plan(chunkstore.sum_encoded(chunks, low=10))
    assert "min_value" not in got.split("ReadSchema")[-1] and "code_bits" not in got.split("ReadSchema")[-1]


def test_costs_stay_in_generated_code_with_one_exchange_per_grouping(spark, sf_dir):
    df = load(spark, sf_dir, "orders").select(F.lit("s").alias("seq_id"), F.col("o_orderkey").alias("pos"), F.col("o_custkey").alias("value"))
    blocks = plan(cost.compression_ratio(df, Codec("shared_gamma")))
    single = plan(cost.compression_ratio(df, Codec("byte_trim")))
    assert blocks.count("Exchange hashpartitioning") == 2 and single.count("Exchange hashpartitioning") == 1
    assert not any(w in blocks + single for w in ("Python", "Arrow", "Sort"))


def test_encoding_shuffles_once(spark):
    assert plan(chunkstore.encode(numbers(spark), Codec("shared_gamma"))).count("Exchange") == 1


def test_chooser(spark):
    n = 4000
    seq = lambda name, value: spark.range(n).select(F.lit(name).alias("seq_id"), F.col("id").alias("pos"), value.cast("long").alias("value"))
    zero = seq("zeros", F.lit(0))
    small = seq("bits", F.col("id") % 2)
    large = seq("large", F.lit(2**31) + F.col("id") * 9973)
    mixed = seq("mixed", F.when(F.col("id") % 8 == 0, F.lit(2**30)).otherwise(F.lit(0)))
    picked = {r.seq_id: (r.codec, r.k, r.ratio) for r in choose_codec(zero.union(small).union(large).union(mixed)).collect()}
    assert picked["zeros"][0] == "shared_gamma0" and picked["bits"][:2] == ("shared_gamma", 8)
    assert picked["large"][0] in ("plain", "fixed_bytes") and picked["large"][2] == 1.0
    assert picked["mixed"][:2] == ("shared_gamma0", 1)  # as small as the one that decodes value by value
    part = choose_codec(small, sample_mod=4).first()
    assert part.ratio == pytest.approx(picked["bits"][2])


def test_compressed_table(spark):
    df = numbers(spark).select("pos", F.col("value").alias("a"), (F.col("pos") % 3).alias("g"))
    table = CompressedTable.from_df(df, ["a", "g"], {"a": Codec("lane_byte_trim"), "g": Codec("shared_gamma0")}, 1000)
    got = {r.g: (r.n, int(r.total)) for r in table.where("a", 100, 199).group_by("g").sum("a").collect()}
    want = {r.g: (r.n, r.t) for r in df.where("a between 100 and 199").groupBy("g").agg(F.count("a").alias("n"), F.sum("a").alias("t")).collect()}
    assert got == want
    assert int(table.sum("a").first().total) == df.agg(F.sum("a")).first()[0]
