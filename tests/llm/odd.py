"""A table with every odd case: nulls in any column, empty and very long texts, repeated rows, clashing extra columns."""

from pyspark.sql import DataFrame, SparkSession, functions as F

LONG = "word and more " * 9000
EXTRA = ("row", "row_key", "id_key", "score", "keys", "hashes", "set_id", "mix_size", "mix_copies", "clean", "cut", "n", "word", "region", "host")
ROWS = [
    (None, None, None, None, None), (None, "text without an id", "en", "a", 3), (1, None, "en", "a", None), (2, "", "en", None, 0), (3, " \n\t ", None, "a", 4),
    (4, LONG, "en", "b", len(LONG)), (5, LONG, "en", "b", len(LONG)), (6, "short text", "en", "b", 10), (6, "short text", "en", "b", 10), (7, "short text", "en", "b", 10),
    (8, "x" * 100_000, "en", "b", 100_000), (9, "1" * 50_000 + " a@" * 100 + "+1" * 2000, "en", "b", None), (10, "é ü   ñ \U0001f600 end", "en", "c", 9),
]


def odd_documents(spark: SparkSession) -> DataFrame:
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long")
    return docs.withColumns({c: F.lit(f"own {c}") for c in EXTRA})


def own_columns_kept(docs: DataFrame, out: DataFrame) -> bool:
    """The extra columns hold what they held."""
    shared = [c for c in EXTRA if c in out.columns]
    return shared == list(EXTRA) and all(set(r) == {f"own {c}" for c in EXTRA} or tuple(r) == tuple(f"own {c}" for c in EXTRA) for r in out.select(*EXTRA).distinct().collect())


def no_python(df: DataFrame) -> bool:
    plan = df._jdf.queryExecution().executedPlan().toString()
    return not any(w in plan for w in ("Python", "Pandas", "Arrow"))
