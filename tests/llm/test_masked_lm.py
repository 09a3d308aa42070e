import numpy as np
from odd import odd_documents
from pyspark.sql import functions as F

from lanecodec.llm import masked_lm
from lanecodec.llm.shingles import word_fingerprints


def sentences(spark, n, seed):
    """Pairs of words follow each other, so both sides tell about a word."""
    rng = np.random.default_rng(seed)
    rows = [(i, " ".join(f"a{x} b{x} c{x}" for x in rng.integers(0, 20, 12))) for i in range(n)]
    return spark.createDataFrame(rows, "doc_id long, text string")


def test_context_beats_counts_on_held_out_texts(spark):
    train, test = sentences(spark, 1500, 1), sentences(spark, 100, 2)
    words = masked_lm.vocabulary(train)
    mean = lambda model: masked_lm.score(test, words, model).agg(F.sum("log_probability") / F.sum("n_tokens")).first()[0]
    assert mean(masked_lm.train(train, words)) > mean(masked_lm.initial(words)) + 1.0


def test_shuffled_text_scores_lower(spark):
    train = sentences(spark, 1500, 1)
    words = masked_lm.vocabulary(train)
    model = masked_lm.train(train, words)
    text = "a1 b1 c1 a2 b2 c2 a3 b3 c3"
    rows = masked_lm.score(spark.createDataFrame([(1, text), (2, " ".join(sorted(text.split())))], "doc_id long, text string"), words, model).collect()
    score = {r.doc_id: r.log_probability for r in rows}
    assert score[1] > score[2]


def test_probabilities_sum_to_one(spark):
    words = masked_lm.vocabulary(sentences(spark, 50, 3))
    model = masked_lm.initial(words)
    codes = np.arange(words.size)
    context = np.tile([[1, 2, 3, 4]], (words.size, 1))
    assert abs(np.exp(masked_lm.log_probabilities(model, codes, context)).sum() - 1) < 1e-3


def test_gradient_step_raises_the_likelihood(spark):
    words = masked_lm.vocabulary(sentences(spark, 50, 3))
    model = masked_lm.initial(words)
    memory = {k: np.full_like(v, 1e-2) for k, v in model.items()}
    codes, context = np.arange(20), np.arange(80).reshape(20, 4)
    before = masked_lm.log_probabilities(model, codes, context).sum()
    masked_lm.train_step(model, memory, codes, context)
    assert masked_lm.log_probabilities(model, codes, context).sum() > before


def test_odd_rows(spark):
    docs = odd_documents(spark)
    rows = masked_lm.score_corpus(docs).collect()
    assert len(rows) == docs.count()
    assert all((r.mean_log_probability is None) == (r.n_tokens == 0) and r.log_probability <= 0 for r in rows)
    assert masked_lm.score_corpus(docs.where("false")).count() == 0


def test_the_vocabulary_grows_with_the_corpus(spark):
    """Beyond the least number of codes every word that is no rarity has its own."""
    assert [masked_lm.code_count(n) for n in (0, 10**6, 10**9, 10**12)] == [1024, 2048, 16384, 131072]
    rows = [(i, " ".join(f"w{(i * 40 + j) % 4000}" for j in range(40))) for i in range(600)] + [(9999, "once only")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    words = masked_lm.vocabulary(docs, growth=200)
    assert len(words.frequent) == 4000 and words.size == 8192
    codes = words.codes(words.frequent)
    assert len(set(codes.tolist())) == 4000 and (words.counts[codes] == 6).all() and words.counts.sum() == 24002
    model = masked_lm.train(docs, words)
    assert len(model["node"]) == 8192 and model["embed"].shape[1] == 8193
    context = np.tile([[1, 2, 3, 4]], (8192, 1))
    assert abs(np.exp(masked_lm.log_probabilities(model, np.arange(8192), context)).sum() - 1) < 1e-2


def test_probabilities_of_all_words_sum_to_one(spark):
    """Frequent words by their codes, rare ones by the shares of their cells."""
    rng = np.random.default_rng(8)
    rows = [(i, " ".join(f"w{x}" for x in rng.zipf(1.3, 200) % 5000)) for i in range(100)]
    words = masked_lm.vocabulary(spark.createDataFrame(rows, "doc_id long, text string"))
    every = np.unique(word_fingerprints(" ".join(t for _, t in rows).encode())[0]).view(np.int64)
    codes, shares = words.codes_and_shares(every)
    inside = np.bincount(codes, np.exp(shares), words.size)
    assert np.allclose(inside[words.counts > 0], 1, atol=1e-4) and (shares < 0).any() and (shares == 0).any()


def test_scores_are_the_same_for_any_partitioning(spark):
    rng = np.random.default_rng(4)
    rows = [(i, " ".join(f"a{x} b{x} c{x % 7}" for x in rng.integers(0, 400, int(rng.integers(1, 60))))) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")

    def scores(parts):
        texts = docs.repartition(parts)
        words = masked_lm.vocabulary(texts)
        model = masked_lm.train(texts, words, shard_tokens=3000)
        return {r.doc_id: r.mean_log_probability for r in masked_lm.score(texts, words, model).collect()}

    first = scores(1)
    for parts in (3, 16):
        again = scores(parts)
        assert max(abs(first[i] - again[i]) for i in first) < 1e-6


def test_scores_equal_brute_force(spark):
    """Every token's probability by plain arithmetic along the tree, with a trained model of few codes."""
    docs = sentences(spark, 300, 6).unionByName(spark.createDataFrame([(999, "a1 never b2"), (998, "c3")], "doc_id long, text string"))
    words = masked_lm.vocabulary(docs)
    model = masked_lm.train(docs, words)
    got = {r.doc_id: r for r in masked_lm.score(docs, words, model).collect()}
    for r in docs.where("doc_id % 50 = 0 or doc_id > 900").collect():
        codes, shares = words.codes_and_shares(word_fingerprints(r.text.encode())[0].view(np.int64))
        total = 0.0
        for t in range(len(codes)):
            h = np.zeros(masked_lm.WIDTH)
            for i, p in enumerate(masked_lm.PLACES):
                h += model["embed"][i][codes[t + p] if 0 <= t + p < len(codes) else words.size].astype(float)
            h = np.tanh(h)
            node = int(codes[t]) + words.size
            while node > 1:
                parent = node // 2
                z = float(h @ model["node"][parent - 1].astype(float)) + float(model["bias"][parent - 1])
                total -= np.log1p(np.exp(-z if node % 2 == 0 else z))
                node = parent
            total += float(shares[t])
        assert got[r.doc_id].n_tokens == len(codes) and abs(got[r.doc_id].log_probability - total) < 1e-3


def test_log_probabilities_take_one_logarithm_a_token_and_stay_exact():
    rng, size = np.random.default_rng(2), 1024
    model = {"embed": np.zeros((4, size + 1, masked_lm.WIDTH), np.float32), "node": np.zeros((size, masked_lm.WIDTH), np.float32), "bias": (4 * rng.standard_normal(size)).astype(np.float32)}
    codes = np.arange(size)
    got = masked_lm.log_probabilities(model, codes, np.zeros((size, 4), np.int64))
    node, turn = masked_lm._nodes(codes, size)
    assert abs(got + np.log1p(np.exp(-model["bias"].astype(float)[node] * turn)).sum(1)).max() < 1e-6  # 32-bit sums of logarithms were off by more
