import random
import re

from odd import odd_documents

from lanecodec.llm import personal_data

PATTERNS = [
    r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]",
]


def brute(text):
    out = []
    for k, p in enumerate(PATTERNS):
        for m in re.finditer(p, text):
            d = re.sub("[^0-9]", "", m[0])
            if k == 0 or (k == 1 and all(int(x) <= 255 for x in m[0].split("."))) or (k == 2 and 13 <= len(d) <= 19 and personal_data.luhn(d)) or (k == 3 and 9 <= len(d) <= 15):
                out.append((k, *m.span()))
    return out


def test_base_equals_regular_expressions():
    rng = random.Random(6)
    bits = ["a", "@", ".", "b.c", "1", "25", "255", "256", "+", " ", "-", "(", ")", "4785380592391139", "é", "x@y.zz", "1.2.3.4", "+1 (415) 555-1234", "\n", "%", "00", "٣"]
    for _ in range(3000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(1, 30)))
        assert personal_data.base_spans(text) == brute(text), repr(text)


def test_repeated_values_are_found_where_patterns_fail():
    cards = "4465758382889437 4785380592391139"  # side by side they read as one number of 32 digits
    base, spans = personal_data.find(f"pay {cards} now")
    assert base == [] and [(k, e - s) for k, s, e in spans] == [(2, 16), (2, 16)]
    base, spans = personal_data.find("the year 1999 had 12345 of 17.5 and v1.22 on 2020-01-02")
    assert base == [] and spans == []


def test_a_number_of_several_words_beside_a_card():
    text = "call +1 (269) 555-3296 4785380592391139 an"  # the phone pattern runs on into the card, and both are dropped
    base, spans = personal_data.find(text)
    assert base == [] and [text[s:e] for _, s, e in spans] == ["4785380592391139", "+1 (269) 555-3296"]
    assert personal_data.find("see (269) or 555-3296 and +1 or 12")[1] == []


def test_skip_edges_carry_labels_over_any_distance():
    text = "call +14155551234 " + "word " * 500 + "or 14155551234 there"
    base, spans = personal_data.find(text)
    assert len(base) == 1 and (3, text.rindex("14155551234"), text.rindex("14155551234") + 11) in spans
    assert personal_data.find("or 14155551234 there")[1] == []


def test_many_repeats_of_a_marked_value_are_all_found():
    for n in (30, 500):
        text = "call +14155551234 " + "or 14155551234 then " * n
        base, spans = personal_data.find(text)
        assert len(base) == 1 and len(spans) == n + 1
    text = "host 8.8.8.8 " + "and v8.8.8.8x " * 3
    assert sum(k == 1 for k, _, _ in personal_data.find(text)[0]) == 4


def test_digits_of_any_script_and_long_runs_of_zeros():
    others = [chr(c) for c in range(0x110000) if not 0xD800 <= c <= 0xDFFF and (chr(c).isdigit() or chr(c).isnumeric()) and c > 127]
    for c in others:
        for text in (f"version 1.2.3.{c} ok", f"+{c}{c}{c} ({c}{c}{c}) {c} 1.{c}.3.4 {c * 16} 4785380592391139{c}", f"{c}@{c}.{c} 12{c}-4567"):
            personal_data.find(text)
    zeros = "0" * 5000
    assert personal_data.find(f"{zeros}1.2.3.4 and {zeros}.0.0.0")[0][:2] == [(1, 0, 5007), (1, 5012, 10018)]
    rng = random.Random(3)
    for _ in range(300):
        personal_data.find("".join(rng.choice([*"0123456789.+-() @ab", *rng.sample(others, 4)]) for _ in range(60)))


def test_mask_joins_overlaps():
    text = "a 4785380592391139 b x@y.zz"
    assert personal_data.mask(text, personal_data.find(text)[1]) == "a [CARD] b [EMAIL]"


def test_odd_rows(spark):
    docs = odd_documents(spark)
    assert personal_data.scan(docs).count() == docs.count()
    assert personal_data.scan(docs.where("false")).count() == 0
