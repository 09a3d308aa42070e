"""Inverted lists: sorted document ids per term, coded as gaps.

Null texts have no terms and null ids are in no list; repeated documents count once; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..codec import Codec
from .chunkstore import CHUNK_VALUES, encode


def postings(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(term, doc_id): distinct pairs of lower-cased words and documents; a word is what stands between blanks."""
    words = F.explode(F.array_distinct(F.split(F.lower(F.col(text)), "[ \\t\\n\\r]+")))
    return docs.select(words.alias("term"), F.col(doc_id).cast("long").alias("doc_id")).where("term <> '' and doc_id is not null").distinct()


#: Document ids of one term are ranked in stretches of so many ids, so that a term of all documents spreads over tasks.
STRETCH = 1 << 20


def _ranked(lists: DataFrame) -> DataFrame:
    """(term, doc_id, pos, before): place of each id in its term's list and the id before it.

    Windows run over one stretch of ids of one term; counts and last ids of the stretches, one row each, are carried forward.
    """
    rows = lists.withColumn("stretch", F.floor(F.col("doc_id") / STRETCH))
    w = Window.partitionBy("term", "stretch").orderBy("doc_id")
    local = rows.select("term", "stretch", "doc_id", F.row_number().over(w).alias("rank"), F.lag("doc_id").over(w).alias("near"))
    sizes = rows.groupBy("term", "stretch").agg(F.count(F.lit(1)).alias("held"), F.max("doc_id").alias("last"))
    over = Window.partitionBy("term").orderBy("stretch")
    earlier = F.sum("held").over(over.rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select("term", "stretch", F.coalesce(earlier, F.lit(0)).alias("base"), F.lag("last").over(over).alias("carried"))
    pos = (F.col("base") + F.col("rank") - 1).cast("long").alias("pos")
    return local.join(offsets, ["term", "stretch"]).select("term", "doc_id", pos, F.coalesce("near", "carried").alias("before"))


def posting_gaps(lists: DataFrame) -> DataFrame:
    """(seq_id, pos, value): per term the first id, then the differences."""
    gap = F.col("doc_id") - F.coalesce("before", F.lit(0))
    return _ranked(lists).select(F.col("term").alias("seq_id"), "pos", gap.alias("value"))


def encode_postings(lists: DataFrame, codec: Codec = Codec("shared_gamma0", transform="gap"), chunk_values: int = CHUNK_VALUES) -> DataFrame:
    """Chunk rows of the ids themselves; the codec's transform makes the gaps inside each chunk, so chunks decode alone."""
    rows = _ranked(lists).select(F.col("term").alias("seq_id"), "pos", F.col("doc_id").alias("value"))
    return encode(rows, codec, chunk_values=chunk_values)


def intersect_postings(lists: DataFrame, a: str, b: str) -> DataFrame:
    """(doc_id) of the documents with both terms."""
    pick = lambda t: lists.where(F.col("term") == t).select("doc_id")
    return pick(a).join(pick(b), "doc_id", "left_semi")


def difference_postings(lists: DataFrame, a: str, b: str) -> DataFrame:
    """(doc_id) of the documents with the first term and without the second."""
    pick = lambda t: lists.where(F.col("term") == t).select("doc_id")
    return pick(a).join(pick(b), "doc_id", "left_anti")
