"""One query per operator, with production parameters over the whole of its table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from . import contamination, host_rules, html_blocks, jaccard_join, masked_lm, mixing, personal_data, preference, secrets, toxicity
from .common import read


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    planned = mixing.plan(read(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return planned.select(
        "row.doc_id",
        F.col("mix_size").alias("size"),
        F.col("mix_source_size").alias("source_size"),
        F.col("mix_target").alias("target"),
        (F.col("mix_size") * F.col("mix_copies")).alias("taken"),
        F.col("mix_copies").alias("copies"),
    )


def op2_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan(read(spark, sf_dir, "documents").select("doc_id", "text"))
    spans = F.col("secret_spans")
    base = F.filter(spans, lambda s: s["kind"] < len(secrets.STRONG))

    def count(kind: int):
        return F.size(F.filter(spans, lambda s: s["kind"] == kind)).cast("long")

    return found.select(
        "row.doc_id",
        *[count(i).alias(f"n_{k}") for i, k in enumerate(secrets.KINDS)],
        F.sha2(secrets.listing(base), 256).alias("base_sha256"),
        secrets.listing(spans).alias("spans"),
    )


def op3_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = host_rules.judge(read(spark, sf_dir, "documents"))
    return judged.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


def op4_preference(spark: SparkSession, sf_dir: str) -> DataFrame:
    return preference.format_pairs(preference.pair_by_parity(read(spark, sf_dir, "conversations")))


def op5_masked_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return masked_lm.score_corpus(read(spark, sf_dir, "documents"))


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.classes(read(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op7_contamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination.search(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "item_id", "n_shingles", "n_common", "containment")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity.score(docs, toxicity.train(docs, read(spark, sf_dir, "labels"))).select("row.doc_id", "score")
    return scored.select(
        "doc_id",
        F.coalesce(toxicity.fold(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
    )


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = personal_data.scan(read(spark, sf_dir, "documents"))

    def listing(spans):
        name = lambda s: F.element_at(F.array(*[F.lit(k) for k in personal_data.KINDS]), s["kind"] + 1)
        return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", name(s), s["start"].cast("string"), s["end"].cast("string"))), ",")

    def count(kind: int):
        return F.size(F.filter("pii_base", lambda s: s["kind"] == kind)).cast("long")

    return found.select(
        "doc_id",
        *[count(i).alias(f"n_{k}") for i, k in enumerate(personal_data.KINDS)],
        F.sha2(listing(F.col("pii_base")), 256).alias("base_sha256"),
        listing(F.col("pii_spans")).alias("spans"),
    )


def op10_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(read(spark, sf_dir, "pages"))


QUERIES = {
    "op1_mixing": op1_mixing,
    "op2_secrets": op2_secrets,
    "op3_host_rules": op3_host_rules,
    "op4_preference": op4_preference,
    "op5_masked_lm": op5_masked_lm,
    "op6_jaccard_join": op6_jaccard_join,
    "op7_contamination": op7_contamination,
    "op8_toxicity": op8_toxicity,
    "op9_personal_data": op9_personal_data,
    "op10_html_blocks": op10_html_blocks,
}
