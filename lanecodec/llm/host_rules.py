"""Quality rules per document and verdicts per host.

The base rules fail a text by its word count and its repeated words. Three further rules look at its symbols, its repeated
lines and the length of its words; these signs are weak, so a document goes by one of them only if its host does badly by the
same rule. For every rule the failures are aggregated by host (here the column ``source``), and the failure rates are shrunk
with a beta prior that is fitted to all hosts by the method of moments. A host whose shrunk rate by the base rules is above
``reject_rate`` loses all its documents; one whose shrunk rate by a further rule is above ``excess`` times the rate of all
documents loses those that fail this rule.

Defined results: a null or empty text has no words and fails; a null host is a host of its own; with one host, or
hosts that differ no more than chance, the prior keeps a strength of ``max_strength`` documents; repeated rows count
as often as they occur; an empty table gives no rows; other columns are neither read nor returned.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .common import join_small, materialize, slices

SYMBOLS = b"#*$%&|<>"
BLANK_BYTES = b"\t\n\x0b\x0c\r "

MEASURES = "doc_id long, host string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


#: Further rules: many symbols, many repeated lines, words of unusual length.
RULES = {
    "many_symbols": "n_symbols * 20 > word_chars",
    "many_dup_lines": "n_dup_lines * 20 > n_words",
    "odd_words": "word_chars > 9 * n_words OR word_chars < 2 * n_words",
}


def measure_text(text: bytes) -> tuple[int, int, int, int, int]:
    """Words, their code points, symbols, repeated lines, and words within 3-word windows that occur twice or more."""
    words = text.split()
    n = len(words)
    marks = len(text) - len(text.translate(None, SYMBOLS))
    solid = text.translate(None, BLANK_BYTES)
    chars = len(solid) if solid.isascii() else len(solid.decode("utf-8", "replace"))
    lines = [x for x in text.split(b"\n") if x.strip()]
    dup_lines = len(lines) - len(set(lines))
    covered = 0
    grams = list(zip(words, words[1:], words[2:]))
    if len(set(grams)) < len(grams):
        counts: dict[tuple, int] = {}
        for g in grams:
            counts[g] = counts.get(g, 0) + 1
        end = 0
        for i, g in enumerate(grams):
            if counts[g] > 1:
                covered += i + 3 - max(i, end)
                end = i + 3
    return n, chars, marks, dup_lines, covered


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        found = [measure_text(t or b"") for t in batch.column(2).cast(pa.binary()).to_pylist()]
        columns = zip(*found) if found else [[]] * 5
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), *[pa.array(c, pa.int64()) for c in columns]],
            names=["doc_id", "host", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"],
        )


def measures(docs: DataFrame, host: str = "source") -> DataFrame:
    """One row per document with the five counts of its whole text and the verdict of the document rules."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col(host).cast("string").alias("host"), F.col("text").cast("string"))
    failed = (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50)
    return rows.mapInArrow(_measure, MEASURES).withColumns({"base_failed": failed, **{r: F.expr(e) for r, e in RULES.items()}})


def host_verdicts(measured: DataFrame, reject_rate: float = 0.5, max_strength: float = 1000.0, excess: float = 1.05) -> DataFrame:
    """(host, n_docs, shrunk_<rule> .., rejected, bad_<rule> ..): partial counts per host, then one row of moments.

    With m and v the mean and the variance of a rule's rates over hosts, v less the binomial part of the variance leaves what
    hosts truly differ by; the prior's strength is m (1 - m) / that - 1, between 1 and ``max_strength``.
    """
    rules = ["base_failed", *RULES]
    hosts = measured.groupBy("host").agg(F.count(F.lit(1)).alias("n_docs"), *[F.sum(F.col(r).cast("long")).alias(f"n_{r}") for r in rules])
    moments = hosts.agg(
        F.avg(F.lit(1.0) / F.col("n_docs")).alias("inverse_docs"),
        *[(F.sum(f"n_{r}") / F.sum("n_docs")).alias(f"mean_{r}") for r in rules],
        *[F.avg(F.col(f"n_{r}") / F.col("n_docs")).alias(f"rate_{r}") for r in rules],
        *[F.avg(F.col(f"n_{r}") / F.col("n_docs") * (F.col(f"n_{r}") / F.col("n_docs"))).alias(f"square_{r}") for r in rules],
    )

    def strength(rule: str) -> Column:
        mean, rate = F.col(f"mean_{rule}"), F.col(f"rate_{rule}")
        chance = mean * (1 - mean)
        between = F.col(f"square_{rule}") - rate * rate - chance * F.col("inverse_docs")
        fitted = F.greatest(F.lit(1.0), chance / between - 1)
        return F.when(between * F.lit(max_strength + 1) > chance, fitted).otherwise(F.lit(max_strength)).alias(f"strength_{rule}")

    prior = moments.select("*", *[strength(r) for r in rules]).first()  # the one row of an aggregate
    out = hosts
    for r in rules:
        mean, weight = prior[f"mean_{r}"], prior[f"strength_{r}"]
        out = out.withColumn(f"shrunk_{r}", (F.col(f"n_{r}") + F.lit(mean) * F.lit(weight)) / (F.col("n_docs") + F.lit(weight)))
        if r != "base_failed":
            out = out.withColumn(f"bad_{r}", F.col(f"shrunk_{r}") > F.lit(mean) * F.lit(excess))
    return out.withColumn("rejected", F.col("shrunk_base_failed") > F.lit(reject_rate))


def judge(docs: DataFrame, host: str = "source", reject_rate: float = 0.5, max_strength: float = 1000.0, excess: float = 1.05) -> DataFrame:
    """The measures with base_failed, the further rules, the host's verdicts and kept.

    The measures are materialized, as both the hosts' counts and the result read them.
    """
    measured = materialize(measures(docs, host))
    verdicts = materialize(host_verdicts(measured, reject_rate, max_strength, excess)).select(
        F.struct(F.col("host").alias("h")).alias("host_key"), "shrunk_base_failed", "rejected", *[f"bad_{r}" for r in RULES]
    )
    rows = measured.withColumn("host_key", F.struct(F.col("host").alias("h")))
    kept = ~F.col("base_failed") & ~F.col("rejected")
    for r in RULES:
        kept = kept & ~(F.col(r) & F.col(f"bad_{r}"))
    return join_small(rows, verdicts, "host_key").drop("host_key").withColumn("kept", kept)
