import re
from hashlib import md5
from itertools import combinations

import corpus_pipeline
import pytest
from compare import assert_same
from odd import no_python, odd_documents, own_columns_kept
from pyspark.sql import Row

from lanecodec.llm import contamination, jaccard_join, secrets, toxicity
from lanecodec.llm.common import read
from lanecodec.llm.oracle import ORACLE_SQL
from lanecodec.llm.queries import QUERIES


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_queries_equal_sql(spark, sf_dir, name):
    assert_same(QUERIES[name](spark, sf_dir), ORACLE_SQL[name], sf_dir)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE_SQL)))
def test_queries_without_sql_cover_their_table(spark, sf_dir, name):
    table = "pages" if name.startswith("op10") else "documents"
    assert QUERIES[name](spark, sf_dir).count() == read(spark, sf_dir, table).count()


def test_native_queries_run_no_python(spark, sf_dir):
    for name in ("op2_secrets", "op4_preference", "op7_contamination"):
        assert no_python(QUERIES[name](spark, sf_dir))


def test_stages_take_effect(spark, sf_dir):
    docs = read(spark, sf_dir, "documents")
    first = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir).cache()
        assert docs.columns == first and docs.count() > 0, name
    assert contamination.search(docs, read(spark, sf_dir, "benchmark")).count() == 0
    assert jaccard_join.classes(read(spark, sf_dir, "documents")).where("component_id <> doc_id").join(docs, "doc_id").count() == 0
    assert secrets.scan(docs).where("size(secret_spans) > 0").count() == 0
    out = corpus_pipeline.run(spark, sf_dir)
    assert out.columns == [*first, "mix_copy"] and out.count() > docs.count() * 0.8


def plain_words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def plain_shingles(text, k):
    w = plain_words(text)
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def plain_near_copies(rows):
    """Ids that stay: one of each component at five words and four fifths."""
    sets = [(r.doc_id, plain_shingles(r.text, 5)) for r in rows]
    root = {d: d for d, _ in sets}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for (a, x), (b, y) in combinations(sorted(sets), 2):
        if x and y and min(len(x), len(y)) * 100 >= max(len(x), len(y)) * 80 and 100 * len(x & y) >= 80 * len(x | y):
            low, high = sorted((find(a), find(b)))
            root[high] = low
    return {d for d in root if find(d) == d}


def plain_redacted(text):
    kinds = list(secrets.KINDS)
    parts = [(m.start(), i, m.end()) for i, k in enumerate(kinds) for m in re.finditer(secrets.KINDS[k], text) if k != "assign" or len(m[2]) >= 6]
    parts = sorted(p for p in parts if kinds[p[1]] != "blob" or all(re.search(c, text[p[0] : p[2]]) for c in ("[0-9]", "[A-Z]", "[a-z]")))
    meets = lambda p, q: kinds[q[1]] in secrets.COMPLEMENTS[kinds[p[1]]] and abs(p[0] - q[0]) <= secrets.SCOPE and "\n\n" not in text[min(p[0], q[0]) : max(p[0], q[0])]
    out, end = [], 0
    for p in parts:
        if p[1] >= len(secrets.STRONG) and not any(meets(p, q) for q in parts):
            continue
        if p[0] >= end:
            out += [text[end : p[0]], secrets.MARK]
        end = max(end, p[2])
    return "".join(out) + text[end:]


def plain_mix(rows):
    """Copies of each document, by resharing round after round."""
    size = {r.doc_id: len(plain_words(r.text)) for r in rows}
    held = {}
    for r in rows:
        held[r.source] = held.get(r.source, 0) + size[r.doc_id]
    order = sorted(held, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    left, target, open_ = 1.5 * sum(held.values()), {}, set(order)
    while open_:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        full = {s for s in open_ if share[s] > 2 * held[s]}
        if not full:
            target |= share
            break
        for s in full:
            target[s] = 2.0 * held[s]
            left -= target[s]
        open_ -= full
    copies = {}
    for r in rows:
        rate = target[r.source] / held[r.source] if held[r.source] else 0.0
        draw = int(md5(f"{r.doc_id}:mix-1".encode()).hexdigest()[:13], 16) / 2**52
        copies[r.doc_id] = int(rate) + (draw < rate - int(rate))
    return copies


def test_the_pipeline_equals_plain_python(spark, sf_dir):
    """Every row of run(), with the fitted weights of the classifier taken as given."""
    docs = read(spark, sf_dir, "documents")
    model = toxicity.train(docs, read(spark, sf_dir, "labels"))
    rows = [r for r in docs.collect() if model.score(r.text) < 0.5]
    keep = plain_near_copies(rows)
    rows = [r for r in rows if r.doc_id in keep or not plain_words(r.text)]
    items = [s for r in read(spark, sf_dir, "benchmark").collect() if (s := plain_shingles(r.text, 5))]
    rows = [r for r in rows if not any(100 * len(s & plain_shingles(r.text, 5)) >= 80 * len(s) for s in items)]
    rows = [Row(**{**r.asDict(), "text": (t := plain_redacted(r.text or "")) if r.text is not None else None, "n_chars": r.n_chars if r.text is None or t == r.text else len(t)}) for r in rows]
    copies = plain_mix(rows)
    expected = sorted((r.doc_id, r.text, r.n_chars) for r in rows for _ in range(copies[r.doc_id]))
    assert sorted((r.doc_id, r.text, r.n_chars) for r in corpus_pipeline.run(spark, sf_dir).collect()) == expected


def test_stages_on_odd_rows_and_empty_tables(spark, sf_dir):
    for name, stage in corpus_pipeline.STAGES:
        docs = odd_documents(spark)
        out = stage(spark, docs, sf_dir)
        assert own_columns_kept(docs, out) and out.count() <= 2 * docs.count(), name
        assert stage(spark, docs.where("false"), sf_dir).count() == 0, name
