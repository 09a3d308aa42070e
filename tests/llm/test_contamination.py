import random
import re

from odd import no_python, odd_documents, own_columns_kept

from lanecodec.llm import contamination


def plain_set(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute(docs, items):
    out = []
    for d, t in docs:
        for i, x in items:
            a, b = plain_set(t), plain_set(x)
            if b and 100 * len(a & b) >= 80 * len(b):
                out.append((d, i, len(b), len(a & b)))
    return sorted(out)


def test_pairs_equal_brute_force(spark):
    rng = random.Random(3)
    words = [f"v{i}" for i in range(300)]
    items = [(i, " ".join(rng.choice(words) for _ in range(rng.choice([2, 5, 8, 15, 30, 60])))) for i in range(30)] + [(99, None), (98, ""), (97, "a b")]
    docs = []
    for d in range(150):
        w = [rng.choice(words) for _ in range(rng.randint(0, 120))]
        if rng.random() < 0.6:
            part = (rng.choice(items[:30])[1] or "").split()
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                part[rng.randrange(len(part))] = "changed"
            at = rng.randint(0, len(w))
            w[at:at] = part
        docs.append((d, " ".join(w).upper() if d % 5 == 0 else " ".join(w)))
    docs += [(500, "a b"), (501, "a b c")]
    got = contamination.search(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert no_python(got)
    found = sorted((r.doc_id, r.item_id, r.n_shingles, r.n_common) for r in got.collect())
    assert found == brute(docs, items) and len(found) > 40


def test_odd_rows(spark):
    docs = odd_documents(spark)
    items = spark.createDataFrame([(1, "word and more word and more word"), (1, "word and more word and more word"), (None, None), (2, "")], "item_id long, text string")
    got = contamination.search(docs, items)
    assert sorted(r.doc_id for r in got.collect()) == [4, 5]
    out = contamination.decontaminate(docs, items)
    assert own_columns_kept(docs, out) and out.schema.names == docs.schema.names and out.count() == docs.count() - 2
    assert contamination.search(docs, items.where("false")).count() == 0
    assert contamination.decontaminate(docs, items.where("false")).count() == docs.count()
    assert contamination.decontaminate(docs.where("false"), items).count() == 0
