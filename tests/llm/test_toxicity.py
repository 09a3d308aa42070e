import random

import numpy as np
from odd import odd_documents, own_columns_kept
from pyspark.sql import functions as F

from lanecodec.llm import toxicity

BAD = ["vileness", "vilest", "scummy", "idiotic"]


def labelled(spark, n=1500, seed=0, bias=False):
    rng = random.Random(seed)
    docs, labels = [], []
    for i in range(n):
        w = [f"w{rng.randrange(300)}" for _ in range(rng.randint(5, 60))]
        w = ["".join(chr(97 + int(c)) for c in x[1:]) + "x" for x in w]
        toxic = rng.random() < 0.3
        if toxic:
            w.insert(rng.randrange(len(w)), rng.choice(BAD))
        if rng.random() < (0.8 if bias and toxic else 0.1):
            w.insert(0, "muslims")
        docs.append((i, " ".join(w)))
        labels.append((i, int(toxic)))
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_held_out_accuracy(spark):
    docs, labels = labelled(spark)
    scored = toxicity.score(docs, toxicity.train(docs, labels))
    rows = scored.selectExpr("row.doc_id as doc_id", "score").join(labels, "doc_id").where(toxicity.fold(F.col("doc_id")) == 0).collect()
    right = np.mean([(r.score >= 0.5) == bool(r.toxic) for r in rows])
    assert len(rows) > 200 and right > 0.97


def test_swapping_identity_terms_changes_scores_less_with_the_penalty(spark):
    docs, labels = labelled(spark, bias=True)
    gaps = []
    for fairness in (0.0, 20.0):
        model = toxicity.train(docs, labels, fairness=fairness)
        gaps.append(abs(model.score("some muslims walked home") - model.score("some christians walked home")))
        assert model.score("what vilest thing") > model.score("what thing")
    assert gaps[1] < 0.5 * gaps[0]


def test_odd_rows_and_labels(spark):
    docs = odd_documents(spark)
    for labels in ([], [(4, 1)], [(4, 1), (4, 0), (6, 1), (None, 1), (7, None), (8, 7)]):
        table = spark.createDataFrame(labels, "doc_id long, toxic int")
        scored = toxicity.score(docs, toxicity.train(docs, table, keep=lambda c: c.isNotNull()))
        assert scored.count() == docs.count() and all(0 <= r.score <= 1 for r in scored.collect())
    table = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.score(docs.where("false"), toxicity.train(docs, table)).count() == 0
    out = toxicity.remove_toxic(docs, spark.createDataFrame([(4, 0), (5, 0)], "doc_id long, toxic int"), keep=lambda c: c.isNotNull())
    assert own_columns_kept(docs, out) and out.count() == docs.count() and out.schema.names == docs.schema.names
