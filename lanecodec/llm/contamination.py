"""Benchmark decontamination by size-partitioned MinHash containment search, in DataFrame functions only.

An item is contained in a text when at least 80 % of its distinct five-word shingles occur there. Items are partitioned by
size. An item's sketch is its smallest hashes, one more than the number it may miss, so every text that contains the item
holds one of them: the search loses nothing. The largest hash in the sketches of a partition bounds what a text has to be
probed with, and a text is probed only for partitions whose items it is long enough to contain. Candidates are then
verified by comparing the shingles themselves.

Defined results: null and empty texts and items contain nothing and are contained in nothing; an item of fewer than five
words is one shingle and found in texts of just these words; words are lower-cased in A-Z and split at ASCII blanks;
repeated items and repeated rows give repeated pairs only for the rows; an empty benchmark or table gives no rows; null ids
stay null; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .common import BLANKS, join_small, let, materialize, pack

WIDTH = 5
#: Containment, in hundredths.
NEED = 80
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words(text: Column) -> Column:
    lower = F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER)
    return F.filter(F.split(lower, BLANKS + "+"), lambda w: w != "")


def _windows(items: Column, join) -> Column:
    """``join`` of the positions of each shingle; a shorter list is one shingle, an empty one has none."""
    last = F.greatest(F.size(items) - WIDTH + 1, F.lit(1))
    return F.when(F.size(items) > 0, F.transform(F.sequence(F.lit(0), last - 1), join)).otherwise(F.slice(F.transform(items, join), 1, 0))


def shingle_hashes(hashed: Column) -> Column:
    """64-bit hashes of the shingles, from the hashes of the words."""
    return _windows(hashed, lambda i: F.xxhash64(*[F.get(hashed, i + k) for k in range(WIDTH)]))


def shingles(listed: Column) -> Column:
    return F.array_distinct(_windows(listed, lambda i: F.concat_ws(" ", F.slice(listed, i + 1, WIDTH))))


def _hashed(rows: DataFrame, text: str) -> DataFrame:
    return rows.withColumn("hashes", let(F.transform(words(F.col(text)), lambda w: F.xxhash64(w)), shingle_hashes))


def sketches(items: DataFrame, need: int = NEED) -> DataFrame:
    """(item_key, size_class, least, hash): the smallest hashes of each item; least is what a text must hold at least."""
    sets = _hashed(items, "item_text").select("item_key", F.array_sort(F.array_distinct("hashes")).alias("h")).where(F.size("h") > 0)
    q = F.size("h")
    least = F.ceil(q * F.lit(need) / 100).cast("int")
    return sets.select(
        "item_key",
        F.floor(F.log2(q.cast("double"))).cast("int").alias("size_class"),
        least.alias("least"),
        F.explode(F.slice("h", 1, q - least + 1)).alias("hash"),
    )


def _row_key() -> Column:
    """A key of id and text in which nulls are equal."""
    return F.struct(F.col("doc_id").cast("long").alias("i"), F.xxhash64(F.col("text").cast("string")).alias("t")).alias("row_key")


def search(docs: DataFrame, benchmark: DataFrame, need: int = NEED) -> DataFrame:
    """(doc_id, row_key, item_id, n_shingles, n_common, containment): a row for each text and item contained in it."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("item_text"))
    items = materialize(items.distinct().withColumn("item_key", F.struct("item_id", F.xxhash64("item_text").alias("t"))))
    index = materialize(sketches(items, need))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), _row_key())

    held = F.size("hashes")
    cut = F.lit(None).cast("long")
    # At most 31 partitions, whatever the benchmark: one per power of two of the items' size.
    for c in index.groupBy("size_class").agg(F.min("least").alias("least"), F.max("hash").alias("cut")).collect():
        cut = F.greatest(cut, F.when(held >= c["least"], F.lit(c["cut"])))
    probes = (
        _hashed(texts.select("row_key", "text"), "text")
        .withColumn("cut", cut)
        .select("row_key", held.alias("held"), F.explode(F.filter("hashes", lambda h: h <= F.col("cut"))).alias("hash"))
    )
    found = join_small(probes, index.select("hash", "item_key", "least"), "hash", "inner").where("held >= least")
    candidates = materialize(found.select("row_key", "item_key").distinct())

    pairs = join_small(texts, candidates, "row_key", "inner").withColumn("text_shingles", let(words(F.col("text")), shingles))
    wanted = items.select("item_key", "item_id", let(words(F.col("item_text")), shingles).alias("item_shingles"))
    pairs = join_small(pairs, wanted, "item_key", "inner")
    counted = pairs.select(
        "doc_id",
        "row_key",
        "item_id",
        F.size("item_shingles").cast("long").alias("n_shingles"),
        F.size(F.array_intersect("text_shingles", "item_shingles")).cast("long").alias("n_common"),
    )
    return counted.where(F.col("n_common") * 100 >= F.col("n_shingles") * need).withColumn("containment", F.col("n_common") / F.col("n_shingles"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, need: int = NEED) -> DataFrame:
    """The documents that contain no item, with all their columns."""
    dirty = materialize(search(docs, benchmark, need).select("row_key").distinct())
    return join_small(docs.select(pack(docs), _row_key()), dirty, "row_key", "left_anti").select("row.*")
