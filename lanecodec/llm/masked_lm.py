"""Masked pseudo-likelihood scores from a bidirectional window network trained in NumPy.

Every token is predicted from the two tokens before and the two after it. The network sums one embedding per place of the
window, applies tanh, and predicts the token's code along a balanced binary tree, so a prediction costs the logarithm of the
number of codes. That number grows with the cube root of the corpus: the most frequent words have codes of their own, the
others share bucket codes. Within a bucket a word has the share of its cell, one of many more cells by its hash, and the cell's
words are equally likely; so all probabilities of a place sum to one. The summed log-probabilities of all tokens score a document.

Counts of words, codes and cells come from every word of the corpus. Training reads every token once. Documents are dealt by a
hash to shards of about ``SHARD_TOKENS`` tokens, and shards to rounds. In a round each shard trains the network of the round
before on its documents, in the order of their hashes, and the next network has the mean of the shards' changes of each row,
weighted by the shard's uses of it. What a shard does depends on its documents alone, so scores are the same for any
partitioning. A task and the driver hold one network and the counts of the cells.

Defined results: null and empty texts have no tokens, score 0 and a null mean; repeated rows score alike and are trained on as
often as they occur, all in one shard; an empty table gives no rows; columns other than doc_id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import join_small, materialize, slices
from .shingles import mix, word_fingerprints

#: Codes are the power of two from so many times the cube root of the corpus's tokens on, and this many at least.
GROWTH, LEAST_CODES = 12.0, 1024
#: One code in so many is a bucket; words with fewer occurrences have none of their own.
BUCKET_SHARE, MIN_COUNT = 8, 5
#: Cells of rare words for each code.
CELLS = 64
WIDTH = 12
PLACES = (-2, -1, 1, 2)
BATCH = 4096
#: Tokens that a shard gathers before it trains on them, in whole documents.
GATHERED = 1 << 16
SHARD_TOKENS = 2_000_000
ROUNDS = 4
#: Levels of the tree whose nodes are multiplied as one matrix.
TOP = 6
#: Rows of the tables in a slice.
SLICE = 512
SEED = 11


class Vocabulary:
    """Codes by word fingerprint, counts of codes, and counts and distinct words of the cells of rare words."""

    def __init__(self, frequent: np.ndarray, counts: np.ndarray, cells: np.ndarray, distinct: np.ndarray):
        self.frequent = np.sort(frequent)
        self.counts, self.size = counts, len(counts)
        self.buckets = self.size // BUCKET_SHARE
        per_bucket = np.maximum(counts[self.size - self.buckets :], 1.0)
        share = np.maximum(cells, 1.0) / per_bucket[np.arange(len(cells)) % self.buckets] if len(cells) else cells
        self.inside = np.log(share / np.maximum(distinct, 1.0)).astype(np.float32)

    def codes(self, words: np.ndarray) -> np.ndarray:
        return self.codes_and_shares(words)[0]

    def codes_and_shares(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(codes, log shares of the words within their codes)."""
        cell = cell_of(words, len(self.inside))
        bucket = cell % self.buckets + self.size - self.buckets
        if not len(self.frequent):
            return bucket, self.inside[cell]
        at = np.minimum(np.searchsorted(self.frequent, words), len(self.frequent) - 1)
        own = self.frequent[at] == words
        return np.where(own, at, bucket), np.where(own, np.float32(0), self.inside[cell])


def cell_of(words: np.ndarray, cells: int) -> np.ndarray:
    """Cell of each word; ``cells`` is a power of two, and a cell's bucket is its remainder."""
    return (mix(words.view(np.uint64)) & np.uint64(cells - 1)).astype(np.int64)


def code_count(tokens: int, growth: float = GROWTH) -> int:
    """Codes of a corpus."""
    return max(LEAST_CODES, 1 << (ceil(growth * tokens ** (1 / 3)) - 1).bit_length())


def _nodes(codes: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Tree nodes on the way to each of ``size`` codes, and the turns taken there as +1 or -1."""
    heap = codes + size
    shift = np.arange(size.bit_length() - 2, -1, -1)
    return (heap[:, None] >> (shift + 1)) - 1, 1.0 - 2.0 * ((heap[:, None] >> shift) & 1).astype(np.float32)


def initial(vocabulary: Vocabulary) -> dict[str, np.ndarray]:
    """Small random embeddings and node biases that give each code its share of the corpus."""
    rng, size = np.random.default_rng(SEED), vocabulary.size
    mass = np.zeros(2 * size)
    mass[size:] = vocabulary.counts + 0.5
    level = size // 2
    while level:
        mass[level : 2 * level] = mass[2 * level : 4 * level : 2] + mass[2 * level + 1 : 4 * level : 2]
        level //= 2
    bias = np.log(mass[2 : 2 * size : 2] / mass[3 : 2 * size : 2])
    return {
        "embed": 0.1 * rng.standard_normal((len(PLACES), size + 1, WIDTH), np.float32),
        "node": np.zeros((size, WIDTH), np.float32),
        "bias": np.append(bias, 0).astype(np.float32),
    }


def _context(codes: np.ndarray, bounds: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """Codes in the window around the tokens ``at``; ``size`` outside the token's own text. bounds: the text's first and last token + 1."""
    out = np.empty((len(at), len(PLACES)), np.int64)
    for i, p in enumerate(PLACES):
        near = at + p
        inside = (near >= bounds[:, 0]) & (near < bounds[:, 1])
        out[:, i] = np.where(inside, codes[np.clip(near, 0, len(codes) - 1)], size)
    return out


def _hidden(model: dict, context: np.ndarray) -> np.ndarray:
    total = model["embed"][0].take(context[:, 0], 0)  # takes of whole rows cost less than indexing
    for i in range(1, len(PLACES)):
        total += model["embed"][i].take(context[:, i], 0)
    return np.tanh(total, out=total)


def _logits(model: dict, h: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(logits at the nodes of each token, vectors of the nodes below the top levels)."""
    top = min(TOP, node.shape[1])
    upper = np.take_along_axis(h @ model["node"][: (1 << top) - 1].T, node[:, :top], 1)
    w = model["node"].take(node[:, top:], 0)
    z = model["bias"].take(node)
    z[:, :top] += upper
    z[:, top:] += np.einsum("td,tkd->tk", h, w)
    return z, w


def log_probabilities(model: dict, codes: np.ndarray, context: np.ndarray) -> np.ndarray:
    node, turn = _nodes(codes, len(model["node"]))
    z = _logits(model, _hidden(model, context), node)[0] * turn
    less = np.minimum(z, 0).sum(1, dtype=np.float64)
    near = np.exp(-np.abs(z, out=z), out=z)
    return less - np.log(np.prod(np.add(near, 1, dtype=np.float64), 1))  # one logarithm a token: the factors are at most 2


def train_step(model: dict, memory: dict, codes: np.ndarray, context: np.ndarray, rate: float = 0.1, uses: dict | None = None) -> None:
    """One Adagrad step on a batch, on the rows that it touches; ``uses`` counts the uses of each row."""
    size = len(model["node"])
    node, turn = _nodes(codes, size)
    top = min(TOP, node.shape[1])
    head = (1 << top) - 1
    h = _hidden(model, context)
    z, w = _logits(model, h, node)
    pull = (turn / (1 + np.exp(turn * z))).astype(np.float32)  # ascent
    upper = np.zeros((len(codes), head), np.float32)
    np.put_along_axis(upper, node[:, :top], pull[:, :top], 1)
    back = (upper @ model["node"][:head] + np.einsum("tk,tkd->td", pull[:, top:], w)) * (1 - h * h)

    def step(k: str, rows, g: np.ndarray) -> None:
        m, v = memory[k].reshape(-1, *g.shape[1:]), model[k].reshape(-1, *g.shape[1:])
        grown = g * g
        grown += m[rows] if isinstance(rows, slice) else m.take(rows, 0)
        m[rows] = grown
        change = rate * g
        change /= np.add(np.sqrt(grown, out=grown), 1e-6, out=grown)
        v[rows] += change

    def grouped(index: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        order = np.argsort(index.astype(np.uint16) if most <= 1 << 16 else index, kind="stable")  # 16 bits are sorted by digits
        at = index[order]
        begin = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        return order, at[begin], begin, np.diff(np.append(begin, len(at)))

    step("node", slice(0, head), upper.T @ h)
    step("bias", slice(0, head), upper.sum(0))
    if uses is not None:
        uses["node"][:head] += np.bincount(node[:, :top].ravel(), minlength=head)
    if top < node.shape[1]:
        flat = np.ascontiguousarray(pull[:, top:]).ravel()
        order, rows, begin, n = grouped(node[:, top:].ravel(), size)
        scaled = h.take(order // (node.shape[1] - top), 0)
        scaled *= flat.take(order)[:, None]
        step("node", rows, np.add.reduceat(scaled, begin, axis=0))
        step("bias", rows, np.add.reduceat(flat.take(order), begin))
        if uses is not None:
            uses["node"][rows] += n
    order, rows, begin, n = grouped((context + np.arange(len(PLACES)) * (size + 1)).ravel(), len(PLACES) * (size + 1))
    step("embed", rows, np.add.reduceat(back.take(order // len(PLACES), 0), begin, axis=0))
    if uses is not None:
        uses["embed"][rows] += n


def _tokens(texts: list[bytes | None]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first text, words, first token of each text and the end) of runs of texts."""
    at, chunk, size = 0, [], 0
    for i, t in enumerate(texts):
        chunk.append(t or b"")
        size += len(chunk[-1]) + 1
        if size > 1 << 20 or i == len(texts) - 1:
            words, starts = word_fingerprints(b" ".join(chunk))
            ends = np.cumsum([len(x) + 1 for x in chunk])
            yield at, words, np.concatenate([[0], np.searchsorted(starts, ends, "left")])
            at, chunk, size = i + 1, [], 0


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        for _, words, _ in _tokens(batch.column(0).cast(pa.binary()).to_pylist()):
            distinct, n = np.unique(words.view(np.int64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(distinct), pa.array(n)], names=["word", "n"])


def vocabulary(docs: DataFrame, growth: float = GROWTH) -> Vocabulary:
    """Counts of all words of all texts, by fingerprint; the driver gets the frequent words and the cells, which grow with the corpus."""
    words = docs.select("text").mapInArrow(_count, "word long, n long")
    counts = materialize(words.groupBy("word").agg(F.sum("n").alias("n")))
    size = code_count(counts.agg(F.sum("n")).first()[0] or 0, growth)
    buckets, cells = size // BUCKET_SHARE, size // BUCKET_SHARE * CELLS
    top = counts.where(F.col("n") >= MIN_COUNT).orderBy(F.col("n").desc(), "word").limit(size - buckets)
    frequent = materialize(top.select("word", "n"))
    found = frequent.toArrow()
    order = np.argsort(found["word"].to_numpy())
    totals = np.zeros(size)
    totals[: len(order)] = found["n"].to_numpy()[order]

    def per_cell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(cell_of(batch.column(0).to_numpy(), cells)), batch.column(1)], names=["cell", "n"])

    rare = join_small(counts, frequent.select("word"), "word", "left_anti").mapInArrow(per_cell, "cell long, n long")
    table = rare.groupBy("cell").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("d")).toArrow()
    held, distinct = np.zeros(cells), np.zeros(cells)
    at = table["cell"].to_numpy()
    held[at], distinct[at] = table["n"].to_numpy(), table["d"].to_numpy()
    totals[size - buckets :] = held.reshape(-1, buckets).sum(0)
    return Vocabulary(found["word"].to_numpy()[order], totals, held, distinct)


def _rows(model: dict) -> np.ndarray:
    """The tables as rows of WIDTH + 1 numbers: embeddings by place and code, with a zero, then nodes with their biases."""
    embed = model["embed"].reshape(-1, WIDTH)
    nodes = np.concatenate([model["node"], model["bias"][:, None]], 1)
    return np.concatenate([np.concatenate([embed, np.zeros((len(embed), 1), np.float32)], 1), nodes])


_PART = np.dtype([("row", "<u2"), ("uses", "<f4"), ("change", "<f4", (WIDTH + 1,))])


def _mean(parts: list[bytes]) -> np.ndarray:
    """Mean changes of the rows of a slice."""
    uses, total = np.zeros((SLICE, 1)), np.zeros((SLICE, WIDTH + 1))
    for part in parts:
        x = np.frombuffer(part, _PART)
        uses[x["row"], 0] += x["uses"]
        total[x["row"]] += x["change"].astype(np.float64) * x["uses"][:, None]
    return (total / np.maximum(uses, 1)).astype(np.float32)


class _Shard:
    """A network that is trained on one shard's documents as they come."""

    def __init__(self, start: dict):
        self.start, self.size = start, len(start["node"])
        self.model = {k: v.copy() for k, v in start.items()}
        self.memory = {k: np.full_like(v, 1e-2) for k, v in start.items()}
        self.uses = {k: np.zeros(start[k].size // WIDTH, np.int64) for k in ("embed", "node")}
        self.held: list[np.ndarray] = []
        self.tokens = 0

    def add(self, codes: np.ndarray) -> None:
        self.held.append(codes)
        self.tokens += len(codes)
        if self.tokens >= GATHERED:
            self.train()

    def train(self) -> None:
        if not self.tokens:
            return
        codes = np.concatenate(self.held).astype(np.int64)
        first = np.cumsum([0, *map(len, self.held)])
        for i in range(0, len(codes), BATCH):
            part = np.arange(i, min(i + BATCH, len(codes)))
            text = np.searchsorted(first, part, "right") - 1
            bounds = np.stack([first[text], first[text + 1]], 1)
            train_step(self.model, self.memory, codes[part], _context(codes, bounds, part, self.size), uses=self.uses)
        self.held, self.tokens = [], 0

    def changes(self) -> Iterator[tuple[int, bytes]]:
        """(slice, changed rows)."""
        self.train()
        n, rows = np.concatenate([self.uses["embed"], self.uses["node"]]), _rows(self.model) - _rows(self.start)
        for at in range(0, len(n), SLICE):
            some = np.flatnonzero(n[at : at + SLICE])
            if len(some):
                out = np.empty(len(some), _PART)
                out["row"], out["uses"], out["change"] = some, n[at + some], rows[at + some]
                yield at // SLICE, out.tobytes()


def _dealt(docs: DataFrame, words: Vocabulary, shards: int) -> DataFrame:
    """(shard, codes) of all texts with words, written once, each shard whole in a partition and in the order of its documents' hashes."""
    sent = docs.sparkSession.sparkContext.broadcast(words)
    kind = _kind(words.size)

    def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts: list[bytes] = []
            for _, tokens, first in _tokens(batch.column(2).cast(pa.binary()).to_pylist()):
                codes = sent.value.codes(tokens.view(np.int64)).astype(kind)
                texts += [codes[a:b].tobytes() for a, b in zip(first, first[1:])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.binary())], names=["shard", "place", "codes"])

    place = F.xxhash64(F.lit(SEED), F.col("doc_id"), F.xxhash64("text"))
    texts = docs.select(F.pmod(place, F.lit(shards)).alias("shard"), place.alias("place"), "text").where(F.col("text") != "")
    rows = texts.mapInArrow(coded, "shard long, place long, codes binary").repartition("shard").sortWithinPartitions("shard", "place")
    return materialize(rows.select("shard", "codes"))


def _kind(size: int) -> type:
    return np.uint16 if size <= 1 << 16 else np.uint32


def _train_round(dealt: DataFrame, model: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """The network after the shards of ``dealt``, rows (shard, codes), have trained ``model``."""
    sent = dealt.sparkSession.sparkContext.broadcast(model)
    size = len(model["node"])

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, held = None, None

        def finished() -> Iterator[pa.RecordBatch]:
            for at, part in held.changes():
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([shard], pa.int64()), pa.array([part], pa.binary())], names=["slice", "shard", "part"])

        for batch in slices(batches):
            for own, codes in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                if own != shard:
                    if held:
                        yield from finished()
                    shard, held = own, _Shard(sent.value)
                held.add(np.frombuffer(codes, _kind(size)))
        if held:
            yield from finished()

    def add(table: pa.Table) -> pa.Table:
        table = table.sort_by("shard")
        return pa.table({"slice": table["slice"][:1], "shard": table["shard"][:1], "part": pa.array([_mean(table["part"].to_pylist()).tobytes()], pa.binary())})

    schema = "slice int, shard long, part binary"
    sums = dealt.mapInArrow(local, schema).groupBy("slice").applyInArrow(add, schema)
    model = {k: v.copy() for k, v in model.items()}
    embed, border = model["embed"].reshape(-1, WIDTH), len(PLACES) * (size + 1)
    for r in sums.toLocalIterator():  # one network, added to in place
        change = np.frombuffer(r["part"], np.float32).reshape(SLICE, -1)
        at = r["slice"] * SLICE
        inside = max(0, min(border - at, SLICE))  # a slice may hold the last embeddings and the first nodes
        embed[at : at + inside] += change[:inside, :WIDTH]
        node = at + inside - border
        if inside < SLICE:
            part = model["node"][node : node + SLICE - inside]
            part += change[inside : inside + len(part), :WIDTH]
            model["bias"][node : node + SLICE - inside] += change[inside : inside + len(part), WIDTH]
    sent.unpersist()
    return model


def train(docs: DataFrame, words: Vocabulary, rounds: int = ROUNDS, shard_tokens: int = SHARD_TOKENS) -> dict[str, np.ndarray]:
    """The network after all rounds; rounds without shards are skipped."""
    shards = max(1, ceil(float(words.counts.sum()) / shard_tokens))
    dealt, model = _dealt(docs, words, shards), initial(words)
    for i in range(min(rounds, shards)):
        model = _train_round(dealt.where(F.pmod("shard", F.lit(rounds)) == i), model)
    return model


def score(docs: DataFrame, words: Vocabulary, model: dict[str, np.ndarray]) -> DataFrame:
    """(doc_id, n_tokens, log_probability, mean_log_probability) over every token of the whole text."""
    sent = docs.sparkSession.sparkContext.broadcast((words, model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, model = sent.value
        for batch in slices(batches):
            n, total = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows)
            for at, tokens, first in _tokens(batch.column(1).cast(pa.binary()).to_pylist()):
                codes, shares = words.codes_and_shares(tokens.view(np.int64))
                size = np.diff(first)
                for i in range(0, len(codes), 8192):
                    part = np.arange(i, min(i + 8192, len(codes)))
                    text = np.searchsorted(first, part, "right") - 1
                    bounds = np.stack([first[text], first[text + 1]], 1)
                    found = log_probabilities(model, codes[part], _context(codes, bounds, part, words.size)) + shares[part]
                    total[at : at + len(size)] += np.bincount(text, found, len(size))
                n[at : at + len(size)] = size
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(total)], names=["doc_id", "n_tokens", "log_probability"])

    scored = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, log_probability double")
    return scored.withColumn("mean_log_probability", F.when(F.col("n_tokens") > 0, F.col("log_probability") / F.col("n_tokens")))


def score_corpus(docs: DataFrame) -> DataFrame:
    """Train on the documents and score them."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    words = vocabulary(texts)
    return score(texts, words, train(texts, words))
