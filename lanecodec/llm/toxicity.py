"""A toxicity classifier with counterfactual regularisation.

Features are the distinct words of a text and the leading four to six letters of each. Those that tell the classes apart
are found by counting over the labelled rows; a logistic model is then fitted in NumPy. Each labelled text that mentions an
identity group has a counterfactual twin with the term swapped for another group's, and the squared difference of the two
scores is part of the loss, so the model cannot lean on the mention itself.

Defined results: null and empty texts get the score of a text without features; labels of several rows of one id all count;
rows with a null label or id are not learned from; with no labelled row, or one class only, every score is the smoothed
share of toxic labels (0.5 without labels, predicted as the rule score >= 0.5 says); repeated rows are scored alike; an empty
table gives no rows; label columns and other columns are never read as inputs.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, functions as F

from .common import materialize, pack, slices

#: Labelled documents the model is fitted on at most, taken by a hash of their ids; a documented bound on the fit alone.
FIT_ROWS = 20_000
FEATURES = 4096
LEAST_DOCS = 4
#: Standard deviations by which a feature's toxic count must differ from its expectation.
LEAST_DEVIATION = 3.5
#: Squared score differences count this much against the mean log loss.
FAIRNESS = 1.0

#: Groups of interchangeable identity terms (fixed word lists).
IDENTITY_TERMS = (
    "women men girls boys females males".split(),
    "woman man girl boy female male".split(),
    "muslims christians jews hindus buddhists atheists catholics".split(),
    "muslim christian jewish hindu buddhist atheist catholic".split(),
    "gay straight lesbian bisexual transgender queer heterosexual".split(),
    "black white asian african european latino hispanic arab indian".split(),
    "americans mexicans chinese russians germans french immigrants refugees".split(),
    "disabled blind deaf elderly young".split(),
    "frauen männer mädchen jungen".split(),
    "femmes hommes filles garçons".split(),
    "mujeres hombres chicas chicos".split(),
)
SWAP = {t: g[(i + 1) % len(g)] for g in IDENTITY_TERMS for i, t in enumerate(g)}
_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> set[str]:
    return set(_WORD.findall(text.lower())) if text else set()


def features_of(words) -> set[str]:
    out = set(words)
    for w in words:
        for k in (4, 5, 6):
            if len(w) > k:
                out.add(w[:k] + "*")
    return out


def swapped(words: set[str]) -> set[str] | None:
    """The words with every identity term replaced by the next of its group; None without such a term."""
    if words.isdisjoint(SWAP):
        return None
    return {SWAP.get(w, w) for w in words}


def fold(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def _feature_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per task and feature, in how many toxic and other texts it occurs."""
    counts: dict[str, list[int]] = {}

    def flush() -> pa.RecordBatch:
        names = list(counts)
        both = [pa.array([counts[f][k] for f in names], pa.int64()) for k in (0, 1)]
        counts.clear()
        return pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *both], names=["feature", "n0", "n1"])

    for batch in slices(batches):
        for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            for f in features_of(words_of(text)):
                counts.setdefault(f, [0, 0])[y] += 1
            if len(counts) > 300_000:
                yield flush()
    yield flush()


class Model:
    """Feature weights with an intercept; scores are probabilities."""

    def __init__(self, weights: dict[str, float], bias: float):
        self.weights, self.bias = weights, bias
        self.heads = {f.rstrip("*")[:4] for f in weights}

    def score(self, text: str | None) -> float:
        z = self.bias
        if text:
            near = {w for w in set(_WORD.findall(text.lower())) if w[:4] in self.heads}
            for f in sorted(features_of(near)):
                z += self.weights.get(f, 0.0)
        return float(1 / (1 + np.exp(-max(-50.0, min(50.0, z)))))


def fit(x: list[list[int]], twin: list[list[int] | None], y: np.ndarray, n: int, fairness: float = FAIRNESS, steps: int = 300, decay: float = 2e-4):
    """Weights and intercept that minimise log loss + decay |w|^2 + fairness * mean squared score change of the twins, by Adam."""

    def flat(rows):
        return np.concatenate([np.zeros(0, int), *[np.array(r, int) for r in rows]]).astype(int), np.repeat(np.arange(len(rows)), [len(r) for r in rows])

    col, row = flat(x)
    pairs = [i for i, t in enumerate(twin) if t is not None]
    pcol, prow = flat([x[i] for i in pairs])
    tcol, trow = flat([twin[i] for i in pairs])
    share = (y.sum() + 1) / (len(y) + 2)
    w, b = np.zeros(n), float(np.log(share / (1 - share)))
    mean, square = np.zeros(n + 1), np.zeros(n + 1)
    sigmoid = lambda z: 1 / (1 + np.exp(-z))
    for step in range(1, steps + 1):
        p = sigmoid(np.bincount(row, w[col], len(x)) + b)
        miss = (p - y) / len(y)
        g = np.bincount(col, miss[row], n) + decay * w
        gb = miss.sum()
        if pairs:
            s = sigmoid(np.bincount(prow, w[pcol], len(pairs)) + b)
            t = sigmoid(np.bincount(trow, w[tcol], len(pairs)) + b)
            pull = 2 * fairness * (s - t) / len(pairs)
            gs, gt = pull * s * (1 - s), -pull * t * (1 - t)
            g += np.bincount(pcol, gs[prow], n) + np.bincount(tcol, gt[trow], n)
            gb += (gs + gt).sum()
        full = np.append(g, gb)
        mean = 0.9 * mean + 0.1 * full
        square = 0.99 * square + 0.01 * full * full
        move = 0.05 * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.99**step)) + 1e-8)
        w, b = w - move[:-1], b - move[-1]
    return w, float(b)


def train(docs: DataFrame, labels: DataFrame, fairness: float = FAIRNESS, fit_rows: int = FIT_ROWS, keep=lambda doc_id: fold(doc_id) != 0) -> Model:
    """A model of ``labels.toxic`` from the rows whose id passes ``keep``."""
    known = labels.select(F.col("doc_id").cast("long").alias("id"), F.col("toxic").cast("int").alias("y"))
    known = known.where(F.col("id").isNotNull() & F.col("y").isin(0, 1) & keep(F.col("id")))
    known = known.orderBy(F.xxhash64("id"), "id", "y").limit(fit_rows)
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))
    # at most fit_rows pairs of numbers are broadcast, and the texts of as many labels written, as three passes read them
    rows = materialize(texts.join(F.broadcast(known), "id").select("text", "y"))
    n0, n1 = F.sum("n0").alias("n0"), F.sum("n1").alias("n1")
    total = materialize(rows.mapInArrow(_feature_rows, "feature string, n0 long, n1 long").groupBy("feature").agg(n0, n1))
    sizes = rows.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("y"), F.lit(0)).alias("p")).first()
    share = (sizes["p"] + 0.5) / (sizes["n"] + 1) if sizes["n"] else 0.5
    if sizes["n"] == 0 or sizes["p"] in (0, sizes["n"]):
        return Model({}, float(np.log(share / (1 - share))))
    both, rate = F.col("n0") + F.col("n1"), sizes["p"] / sizes["n"]
    deviation = F.abs(F.col("n1") - both * F.lit(rate)) / F.sqrt(both * F.lit(rate * (1 - rate)))
    telling = total.withColumn("deviation", deviation).where((both >= LEAST_DOCS) & (F.col("deviation") >= LEAST_DEVIATION))
    common = telling.orderBy(F.col("deviation").desc(), "feature").limit(FEATURES)
    names = sorted({r["feature"] for r in common.select("feature").collect()} | set(SWAP))
    place = {f: i for i, f in enumerate(names)}

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = lambda ws: sorted(place[f] for f in features_of(ws) if f in place)
        for batch in slices(batches):
            words = [words_of(t) for t in batch.column(0).to_pylist()]
            others = [swapped(w) for w in words]
            ints = pa.list_(pa.int32())
            yield pa.RecordBatch.from_arrays(
                [pa.array(map(code, words), ints), pa.array([None if o is None else code(o) for o in others], ints), batch.column(1)],
                names=["x", "twin", "y"],
            )

    sample = rows.mapInArrow(encode, "x array<int>, twin array<int>, y int").collect()  # at most fit_rows short lists
    sample.sort(key=lambda r: (r.y, r.x))
    w, b = fit([r.x for r in sample], [r.twin for r in sample], np.array([r.y for r in sample], float), len(names), fairness)
    return Model({f: float(v) for f, v in zip(names, w) if v}, b)


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """(row, score): the document as a struct and the score of its whole text."""
    weights, bias, at = model.weights, model.bias, docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        local = Model(weights, bias)
        for batch in slices(batches):
            scores = [local.score(t) for t in pc.struct_field(batch.column(0), [at]).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["row", "score"])

    rows = docs.select(pack(docs))
    return rows.mapInArrow(run, type(rows.schema)([*rows.schema.fields]).add("score", "double"))


def remove_toxic(docs: DataFrame, labels: DataFrame, cut: float = 0.5, **options) -> DataFrame:
    """The documents that score below ``cut``, with all their columns."""
    return score(docs, train(docs, labels, **options)).where(F.col("score") < cut).select("row.*")
