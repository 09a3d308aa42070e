"""Mixing sources to target weights.

Tokens are aggregated per source; a water-filling turns weights into token targets that never exceed
``max_repeats`` times what a source has; each document is then emitted floor(rate) times plus one copy
drawn from a hash of its id with the fractional part as probability.

Defined results: a null text has size 0; a null source is a source of its own, ordered last; a source
without words has target and rate 0; rows with equal ids share one draw, so repeated rows are repeated alike,
and null ids draw as the id "null"; an empty table gives no rows; an input column named like one that the mix adds is
replaced by it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from .common import join_small, materialize, pack, word_count

#: Weights given to the sources in code point order, repeating.
WEIGHTS = (5, 2, 1)
SEED = "mix-1"


def draw(doc_id: Column, seed: str = SEED) -> Column:
    """A uniform number in [0, 1) from the first 52 bits of a digest of the id."""
    digest = F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(":" + seed)))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(2**52))


def source_sizes(docs: DataFrame) -> DataFrame:
    """(source, source_size): one row per source, with map-side sums, so that a hot source moves a few rows only."""
    return docs.groupBy("source").agg(F.sum(word_count(F.col("text"))).alias("source_size"))


def targets(sizes: DataFrame, weights=WEIGHTS, budget: float = 1.5, max_repeats: float = 2.0) -> DataFrame:
    """(source, source_size, target, rate): weighted shares of ``budget`` times all tokens, none above its cap.

    With t = weight * level for free sources, the level follows from the sources sorted by cap / weight: those
    before the first one whose cap holds at the level of the rest are capped. The windows run over one row per source.
    """
    ws = F.array(*[F.lit(float(w)) for w in weights])
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source"))
    everything = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    by_ratio = Window.orderBy("ratio", "place")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    after = by_ratio.rowsBetween(0, Window.unboundedFollowing)
    ranked = (
        sizes.withColumn("place", F.row_number().over(by_name))
        .withColumn("weight", F.element_at(ws, ((F.col("place") - 1) % len(weights) + 1).cast("int")))
        .withColumn("cap", F.col("source_size") * F.lit(float(max_repeats)))
        .withColumn("wanted", F.sum("source_size").over(everything) * F.lit(float(budget)))
        .withColumn("ratio", F.col("cap") / F.col("weight"))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("weight_left", F.sum("weight").over(after))
        .withColumn("level", (F.col("wanted") - F.col("capped_before")) / F.col("weight_left"))
    )
    # The first level that its own source can take; the levels after it count sources as capped that are not.
    free = F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "place", "level"))
    level = F.coalesce(F.min(free).over(everything)["level"], F.max("ratio").over(everything))
    return (
        ranked.withColumn("target", F.least(F.col("weight") * level, F.col("cap")))
        .withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
        .select("source", "source_size", "target", "rate")
    )


def plan(docs: DataFrame, weights=WEIGHTS, budget: float = 1.5, max_repeats: float = 2.0, seed: str = SEED) -> DataFrame:
    """(row, mix_size, mix_source_size, mix_target, mix_copies): the document as a struct, and its part of the plan."""
    goal = materialize(targets(source_sizes(docs), weights, budget, max_repeats))
    goal = goal.select(
        F.struct(F.col("source").alias("s")).alias("mix_key"),
        F.col("source_size").alias("mix_source_size"),
        F.col("target").alias("mix_target"),
        F.col("rate").alias("mix_rate"),
    )
    rows = docs.select(pack(docs), word_count(F.col("text")).alias("mix_size"), F.struct(F.col("source").alias("s")).alias("mix_key"))
    whole = F.floor("mix_rate")
    extra = (draw(F.col("row.doc_id"), seed) < F.col("mix_rate") - whole).cast("long")
    return join_small(rows, goal, "mix_key").withColumn("mix_copies", whole + extra).drop("mix_key", "mix_rate")


def emit(planned: DataFrame) -> DataFrame:
    """Each planned document mix_copies times, numbered from 0 in mix_copy."""
    kept = planned.where(F.col("mix_copies") > 0)
    return kept.withColumn("mix_copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("mix_copies") - 1)))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: the input columns and mix_copy."""
    own = [F.col(f"row.`{c}`") for c in docs.columns if c != "mix_copy"]
    return emit(plan(docs, **options)).select(*own, "mix_copy")
