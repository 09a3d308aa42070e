import random
import re
from itertools import combinations

import numpy as np
import pytest
from odd import odd_documents, own_columns_kept

from lanecodec.llm import jaccard_join
from lanecodec.llm.components import components
from lanecodec.llm.shingles import shingle_sets, word_fingerprints


def lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text)


def plain_set(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", lower(text or ""))
    return {tuple(w[i : i + 3]) for i in range(len(w) - 2)} if len(w) >= 3 else {tuple(w)} if w else set()


def brute(rows):
    sets = [plain_set(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in combinations(range(len(rows)), 2):
        a, b = sets[i], sets[j]
        if a and b and 100 * len(a & b) >= 90 * len(a | b):
            root[find(i)] = find(j)
    groups = {}
    for i, (d, _) in enumerate(rows):
        groups.setdefault(find(i), []).append(d)
    return sorted((d, len(sets[i]), min(groups[find(i)])) for i, (d, _) in enumerate(rows))


def corpus(seed, n=160):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    bases = [[rng.choice(words) for _ in range(rng.choice([1, 2, 3, 5, 9, 12, 13, 22, 40, 80, 200]))] for _ in range(25)]
    texts = []
    for _ in range(n):
        w = list(rng.choice(bases))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3, 6])):
            i = rng.randrange(len(w))
            act = rng.random()
            if act < 0.4:
                w[i] = rng.choice(words)
            elif act < 0.7 and len(w) > 1:
                del w[i]
            else:
                w.insert(i, rng.choice(words))
        t = rng.choice([" ", "  ", "\n"]).join(w)
        texts.append(t.upper() if rng.random() < 0.2 else t)
    return [(1000 + 7 * i, t) for i, t in enumerate(texts)] + [(1, ""), (2, None), (3, "\n")]


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("limits", [{}, {"max_sets": 6}, {"max_entries": 900}])
def test_components_equal_brute_force(spark, seed, limits):
    rows = corpus(seed)
    got = jaccard_join.classes(spark.createDataFrame(rows, "doc_id long, text string"), **limits)
    assert sorted(map(tuple, got.collect())) == brute(rows)


def test_fingerprints_follow_the_words():
    texts = [None, "", "a", "a b", "a b c", "A  b\tc", "a b c d", "ab c d", "é x y", "a b c d"]
    sets = shingle_sets([t.encode() if t is not None else None for t in texts])
    assert [len(s) for s in sets] == [len(plain_set(t)) for t in texts]
    for i, j in combinations(range(len(texts)), 2):
        assert len(np.intersect1d(sets[i], sets[j])) == len(plain_set(texts[i]) & plain_set(texts[j]))


@pytest.mark.parametrize("need", [70, 80, 90])
def test_heads_of_linked_sets_share_enough(need):
    rng = np.random.default_rng(need)
    for n in [*range(1, 60), 100, 300, 611, 1500]:
        for _ in range(8):
            pool = np.unique(rng.integers(0, 2**63, 3 * n).astype(np.uint64))
            rng.shuffle(pool)
            more = int(rng.integers(0, n * (100 - need) // need + 1))
            less = int(rng.integers(0, n * (100 - need) // 100 + 1))
            x, y = np.sort(pool[:n]), np.sort(pool[less : n + more])
            both = n - less
            if 100 * both < need * (n + more):
                continue
            common = np.sort(rng.choice(pool, len(pool) // 3, replace=False))
            held = np.intersect1d(jaccard_join.head(x, common, need), jaccard_join.head(y, common, need))
            keys = [set(jaccard_join.part_keys(s, common, need).tolist()) for s in (x, y)]
            assert keys[0] & keys[1] or (x.tolist() == y.tolist()) or len(np.setxor1d(x, y)) == 0
            assert len(held) >= max(jaccard_join.least_shared(len(x), need), jaccard_join.least_shared(len(y), need)) > 0


def test_words_that_collide_under_polynomials_differ():
    for n in (1024, 2048, 4096):
        a = "".join("ab"[bin(i).count("1") % 2] for i in range(n))
        b = a.translate(str.maketrans("ab", "ba"))
        sets = shingle_sets([f"x y {a} z {a} {b} {a} x y {b}".encode(), a.encode(), b.encode()])
        assert [len(s) for s in sets] == [len(plain_set(f"x y {a} z {a} {b} {a} x y {b}")), 1, 1] and sets[1][0] != sets[2][0]
    assert len({int(word_fingerprints(("w" * i).encode())[0][0]) for i in range(1, 600)}) == 599


def test_no_limit_on_the_size_of_a_set():
    s = np.arange(12_000_000, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    s.sort()
    assert len(jaccard_join.head(s, np.zeros(0, np.uint64), 80)) == 2_400_000 + 1 + 1_200_000
    assert len(jaccard_join.part_keys(s, np.zeros(0, np.uint64), 80)) > 2_400_000


def test_regions_are_divided_by_pivots():
    """A region of several dense groups: the same components as by all pairs, with fewer distances taken."""
    rng = np.random.default_rng(3)
    sets, bases = [], [np.unique(rng.integers(0, 2**63, 200).astype(np.uint64)) for _ in range(30)]
    for i in range(300):
        s = bases[i % 30].copy()
        s[rng.integers(0, len(s), int(rng.integers(0, 14)))] = rng.integers(0, 2**63, 1).astype(np.uint64)
        sets.append(np.unique(s))
    names = [bytes([i // 256, i % 256]) * 8 for i in range(len(sets))]
    roots, divided, compared = jaccard_join.join_region(names, sets)
    root = list(range(len(sets)))

    def find(i):
        return i if root[i] == i else find(root[i])

    for i, j in combinations(range(len(sets)), 2):
        both = len(np.intersect1d(sets[i], sets[j]))
        if 100 * both >= 90 * (len(sets[i]) + len(sets[j]) - both):
            root[max(find(i), find(j))] = min(find(i), find(j))
    assert roots == [names[find(i)] for i in range(len(sets))]
    assert divided > 1 and compared < 300 * 299 / 2


def test_a_large_family_is_divided_by_the_cluster(spark):
    """Many variants of one template and few sets beside them: no set of the template's component is dealt out with all others of it."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(120):
        w = list(base)
        w[rng.randrange(300)] = f"x{i}"
        rows.append((i, " ".join(w)))
    rows += [(1000 + i, " ".join(base[: 100 + i] + [f"y{i}z{j}" for j in range(150)])) for i in range(5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, jaccard_join.classes(docs, max_sets=8).collect())) == brute(rows)
    _, _, held = jaccard_join.families(docs)
    regions, links = jaccard_join.divide(held, max_sets=8)
    assert links and regions.count() < 4 * held.count()


def test_small_windows_and_few_common_shingles_change_nothing(spark, monkeypatch):
    rows = corpus(3)
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    monkeypatch.setattr(jaccard_join, "COMMON", 2)
    assert sorted(map(tuple, jaccard_join.classes(docs, window=50).collect())) == brute(rows)


def test_components_of_stars_paths_and_rings(spark):
    rng = random.Random(2)
    name = rng.sample(range(10**9), 2000)
    edges = [(name[0], name[i]) for i in range(1, 500)] + [(name[i], name[i + 1]) for i in range(600, 1100)] + [(name[1200 + i], name[1200 + (i + 1) % 100]) for i in range(100)]
    found = {}
    for r in components(spark.createDataFrame(edges, "u long, v long")).collect():
        found.setdefault(r.root, set()).add(r.node)
    assert sorted(map(len, found.values())) == [100, 500, 501] and all(k in v for k, v in found.items())
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_one_document_of_each_group_stays(spark):
    rows = corpus(9)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted(r.doc_id for r in jaccard_join.deduplicate(docs).collect())
    assert kept == sorted({c for _, n, c in brute(rows) if n} | {1, 2, 3})


def test_odd_rows(spark):
    docs = odd_documents(spark)
    assert jaccard_join.classes(docs).count() == docs.count()
    out = jaccard_join.deduplicate(docs)
    assert own_columns_kept(docs, out) and out.schema.names == docs.schema.names
    assert sorted(str(r.doc_id) for r in out.collect()) == sorted(["None", "None", "1", "2", "3", "4", "6", "8", "9", "10"])
    assert jaccard_join.classes(docs.where("false")).count() == 0 and jaccard_join.deduplicate(docs.where("false")).count() == 0


def plain_groups(rows, k, need):
    """Documents with words and the least id of their component, by all pairs."""
    sets = {}
    for d, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(t or ""))
        if w:
            sets[d] = {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))}
    root = {d: d for d in sets}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for a, b in combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        if min(len(x), len(y)) * 100 >= max(len(x), len(y)) * need and 100 * len(x & y) >= need * len(x | y):
            low, high = sorted((find(a), find(b)))
            root[high] = low
    return {d: find(d) for d in sets}


@pytest.mark.parametrize("limits", [{}, {"max_sets": 6}, {"max_entries": 900}])
@pytest.mark.parametrize("k, need", [(5, 80), (2, 70)])
def test_other_widths_and_similarities_equal_brute_force(spark, k, need, limits):
    rows = corpus(4)
    got = jaccard_join.classes(spark.createDataFrame(rows, "doc_id long, text string"), k=k, need=need, **limits)
    assert {r.doc_id: r.component_id for r in got.collect() if r.n_shingles} == plain_groups(rows, k, need)


def test_the_pipeline_drops_near_copies_at_five_words_and_four_fifths(spark, sf_dir):
    import corpus_pipeline

    rows = corpus(9)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted(r.doc_id for r in dict(corpus_pipeline.STAGES)["near copies"](spark, docs, sf_dir).collect())
    groups = plain_groups(rows, 5, 80)
    assert kept == sorted({*groups.values(), 1, 2, 3}) and len(set(groups.values())) < len(set(plain_groups(rows, 3, 90).values()))
