import random
import re

from odd import odd_documents

from lanecodec.llm import host_rules


def brute(text: str) -> tuple[int, int, int, int, int]:
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    covered = set()
    for i in range(len(words) - 2):
        if sum(words[j : j + 3] == words[i : i + 3] for j in range(len(words) - 2)) > 1:
            covered |= {i, i + 1, i + 2}
    return len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), sum(x in lines[:i] for i, x in enumerate(lines)), len(covered)


def test_measures_equal_brute_force():
    rng = random.Random(1)
    for _ in range(300):
        text = "".join(rng.choice(["a", "b", "a b c ", " ", "\n", "\t", "#", "%%", "é", " ", "\x1c", "\r\n"]) for _ in range(rng.randint(0, 80)))
        assert host_rules.measure_text(text.encode()) == brute(text), repr(text)


def test_bad_host_loses_its_good_documents(spark):
    good = " ".join(f"w{i}" for i in range(60))
    rows = [(i, good, f"h{i % 10}") for i in range(1000)] + [(1000 + i, "few", "bad") for i in range(90)] + [(1090 + i, good, "bad") for i in range(10)]
    rows += [(2000, good, "tiny"), (2001, "few", "tiny"), (2002, "few", None)]
    kept = {r.doc_id: r.kept for r in host_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert all(kept[i] for i in range(1000))
    assert not any(kept[1000 + i] for i in range(100))
    assert kept[2000] and not kept[2001] and not kept[2002]  # one failure of two is shrunk towards the other hosts


def test_weak_signs_count_on_bad_hosts_only(spark):
    good, marked = " ".join(f"w{i}" for i in range(60)), " ".join(f"#w{i}" for i in range(60))
    rows = [(i, good, f"h{i % 10}") for i in range(1000)] + [(1000 + i, marked, "bad") for i in range(40)] + [(1040 + i, good, "bad") for i in range(60)]
    rows += [(2000, marked, "h1")]
    kept = {r.doc_id: r.kept for r in host_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert not any(kept[1000 + i] for i in range(40)) and all(kept[1040 + i] for i in range(60)) and kept[2000]


def test_host_verdicts_change_rows_of_the_given_documents(spark, sf_dir):
    rows = host_rules.judge(spark.read.parquet(f"{sf_dir}/../sf0.01/documents.parquet"))
    assert rows.where("kept <> (not base_failed)").count() > 0 and rows.where("kept and base_failed").isEmpty()
    assert rows.where("not kept and not base_failed and not many_symbols and not many_dup_lines and not odd_words").isEmpty()


def test_odd_rows(spark):
    docs = odd_documents(spark)
    rows = host_rules.judge(docs).collect()
    assert len(rows) == docs.count()
    assert all(r.base_failed and not r.kept for r in rows if r.n_words < 50)
    assert host_rules.judge(docs.where("false")).count() == 0
