import os

import pytest
from pyspark.sql import functions as F

from lanecodec.codec import Codec
from lanecodec.operators import chunkstore
from lanecodec.sources import chunks as source, formats


def numbers(spark, name, n=1000, null_every=7):
    value = F.when(F.col("id") % null_every != 0, F.col("id") * 31 % 97)
    return spark.range(n).select(F.lit(name).alias("seq_id"), F.col("id").alias("pos"), value.alias("value"))


@pytest.mark.parametrize("fmt", formats.FORMATS)
def test_chunks_come_back_from_every_format(spark, tmp_path, fmt):
    names = ["plain", "", 'with "quotes", commas\nand lines', " blanks ", "\\N?", None]
    rows = numbers(spark, "x", 30).drop("seq_id").crossJoin(spark.createDataFrame([(n,) for n in names], "seq_id string")).select("seq_id", "pos", "value")
    nulls = spark.range(10).select(F.lit("nulls").alias("seq_id"), F.col("id").alias("pos"), F.lit(None).cast("long").alias("value"))
    many = numbers(spark, "many", 100_000)
    chunks = chunkstore.encode(rows.unionByName(nulls), Codec("shared_gamma"), chunk_values=8).unionByName(chunkstore.encode(many, Codec("plain"), chunk_values=30_000))
    formats.save_chunks(chunks, str(tmp_path / "t"), fmt)
    back = formats.load_chunks(spark, str(tmp_path / "t"), fmt)
    assert sorted(map(tuple, back.collect()), key=repr) == sorted(map(tuple, chunks.collect()), key=repr)


def test_formats_that_are_unknown_or_empty(spark, tmp_path):
    with pytest.raises(ValueError):
        formats.load_chunks(spark, str(tmp_path), "xml")
    none = spark.createDataFrame([], chunkstore.CHUNK_SCHEMA)
    for fmt in formats.FORMATS:
        formats.save_chunks(none, str(tmp_path / fmt), fmt)
        assert formats.load_chunks(spark, str(tmp_path / fmt), fmt).count() == 0


def test_appends_keep_each_other_and_overwrites_replace(spark, tmp_path):
    source.register(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    folder = str(tmp_path / "t")
    count = lambda: {r.seq_id: r["count"] for r in spark.read.format("intchunks").load(folder).groupBy("seq_id").count().collect()}
    put = lambda name, mode: chunkstore.encode(numbers(spark, name), Codec("byte_trim"), chunk_values=100).write.format("intchunks").mode(mode).save(folder)
    # Two commits that saw the same folder: each adds an index of its own.
    a, b = source.ChunkWriter({"path": folder}, False), source.ChunkWriter({"path": folder}, False)
    a.commit([])
    b.commit([])
    assert len(source._indexes(os.listdir(folder))) == 2 and count() == {}
    put("a", "append")
    put("b", "append")
    assert count() == {"a": 1000, "b": 1000}
    folder = f"file://{folder}"  # an address of the same place
    assert count() == {"a": 1000, "b": 1000}
    put("c", "overwrite")
    assert count() == {"c": 1000}
    assert source.vacuum(folder) == []  # all files are young
    files = len(os.listdir(tmp_path / "t"))
    assert source.vacuum(folder, 0) and len(os.listdir(tmp_path / "t")) < files
    assert count() == {"c": 1000}


def test_reordered_sequences_come_back(spark):
    rows = numbers(spark, "a").unionByName(numbers(spark, "b", 333, 5)).unionByName(numbers(spark, "", 10))
    chunks = chunkstore.encode_reordered(rows, Codec("shared_gamma"), chunk_values=128)
    back = chunkstore.decode_reordered(chunks)
    assert back.exceptAll(rows).isEmpty() and back.count() == rows.count()
    assert chunkstore.decode_reordered(chunkstore.encode_reordered(rows.where("false"), Codec("shared_gamma"))).isEmpty()
    with pytest.raises(Exception, match="no name"):
        some = numbers(spark, "a", 5).withColumn("seq_id", F.when(F.col("pos") != 3, F.col("seq_id")))
        chunkstore.encode_reordered(some, Codec("shared_gamma")).collect()
