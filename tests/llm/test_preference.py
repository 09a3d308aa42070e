from odd import no_python
from pyspark.sql import functions as F

from lanecodec.llm import preference

TURNS = "conv_id long, turn long, role string, text string, prompt string, c string"


def pairs(spark, rows):
    df = preference.format_pairs(preference.pair_by_parity(spark.createDataFrame([(*r, "own", "own") for r in rows], TURNS)))
    assert no_python(df)
    return {r.pair_id: r for r in df.collect()}


def test_prefix_is_rendered_once_and_only_assistant_turns_are_trained(spark):
    rows = [
        (0, 0, "system", "é be kind"), (0, 1, "user", "hi"), (0, 2, "assistant", "hello"), (0, 3, "user", "bye"), (0, 4, "assistant", "bye bye"),
        (1, 0, "system", "é be kind"), (1, 1, "user", "hi"), (1, 2, "assistant", "go away"),
    ]
    r = pairs(spark, rows)[0]
    assert r.paired and r.n_common_turns == 2
    assert r.prompt == "<|system|>\né be kind<|end|>\n<|user|>\nhi<|end|>\n"
    assert r.chosen == "<|assistant|>\nhello<|end|>\n<|user|>\nbye<|end|>\n<|assistant|>\nbye bye<|end|>\n"
    parts = [r.chosen[int(a) : int(b)] for a, b in (s.split(":") for s in r.chosen_spans.split(","))]
    assert parts == ["hello<|end|>", "bye bye<|end|>"]
    a, b = map(int, r.rejected_spans.split(":"))
    assert r.rejected[a:b] == "go away<|end|>"


def test_odd_pairs(spark):
    rows = [
        (2, 0, "user", "same"), (3, 0, "user", "same"), (4, 0, "user", "alone"), (6, None, None, None), (7, None, None, None), (None, 0, "user", "lost"),
        (8, 0, "user", "x"), (8, 0, "user", "x"), (9, 0, "user", "x"), (10, 0, "user", "y" * 200_000), (11, 0, "assistant", ""),
    ]
    got = pairs(spark, rows)
    assert sorted(got) == [1, 2, 3, 4, 5]
    assert got[1].n_common_turns == 1 and got[1].chosen == got[1].rejected == ""
    assert not got[2].paired and got[2].prompt == "" and "alone" in got[2].chosen and got[2].rejected == ""
    assert got[3].n_common_turns == 1 and got[3].prompt == "<||>\n<|end|>\n"
    assert got[4].n_common_turns == 1 and got[4].chosen.count("x<|end|>") == 1
    assert len(got[5].chosen) > 200_000 and got[5].rejected_spans != ""
    empty = preference.format_pairs(preference.pair_by_parity(spark.createDataFrame([], TURNS)))
    assert empty.count() == 0 and empty.where(F.col("paired")).count() == 0


def test_many_turns(spark):
    rows = [(c, t, "assistant" if t % 2 else "user", f"t{t}" if t < 150 else f"{c}/{t}") for c in (0, 1) for t in range(400)]
    r = pairs(spark, rows)[0]
    assert r.n_common_turns == 150
    assert [r.chosen[int(a) : int(b)] for a, b in (s.split(":") for s in r.chosen_spans.split(","))] == [f"0/{t}<|end|>" for t in range(151, 400, 2)]
