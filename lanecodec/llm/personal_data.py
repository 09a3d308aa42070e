"""Personal data by patterns and a skip-chain conditional random field.

Patterns give the base spans. Words with a digit or an at sign are the nodes of a graph per document: neighbours in the
text form a chain, and each word is tied to earlier ones with the same digits or address (skip edges) or with the same
leading digits (a weaker one). Loopy sum-product passing then labels all nodes together, so that a value the patterns
accept in one place is also found where its surroundings hide it. Words with a label other than OTHER outside base spans
become added spans. The potentials are fitted by pseudo-likelihood on seeded labelled sequences made here.

Defined results: null and empty texts have no spans; repeated rows give repeated rows; ties keep pattern order; texts of
any length are read whole, with patterns that take linear time; an empty table gives no rows; other columns pass through.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import slices

KINDS = ("email", "ip", "card", "phone")
LABELS = ("other", *KINDS)
_N = len(LABELS)

# A match can only begin at the start of its run of digits, or right where the match before it ended, so the look-behinds
# change nothing but the time that long runs take.
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_WORD = re.compile(r"[^\x20\x09-\x0D]++")
_MARKED = re.compile(r"[0-9@]")
_DIGIT = re.compile(r"[0-9]")
_LOCAL_NUMBER = re.compile(r"[0-9]{3}-[0-9]{4}\Z")
_QUAD = re.compile(r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}\Z")
_NUMERIC = frozenset("0123456789")
_EDGE_JUNK = "!\"#$%&'()*,./:;<=>?[\\]^_`{|}~-"


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(_DIGIT.findall(s))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) by kind and start; failing matches are dropped and not retried."""
    out = []
    end = 0
    for m in _DOMAIN.finditer(text):
        at = start = m.start()
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        if start < at:
            end = m.end()
            out.append((0, start, end))
    if not _DIGIT.search(text):
        return out
    for m in _IP.finditer(text):
        if all(len(p := part.lstrip("0")) <= 3 and int(p or "0") <= 255 for part in m[0].split(".")):
            out.append((1, *m.span()))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13:
            d = _digits(m[0])
            if 13 <= len(d) <= 19 and luhn(d):
                out.append((2, *m.span()))
    for m in _PHONE.finditer(text):
        if 9 <= len(_digits(m[0])) <= 15:
            out.append((3, *m.span()))
    return out


def _nodes(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int, int]]:
    """(word number, start, end, base label or 0) of words with a digit or an at sign, without the marks around them."""
    spans = sorted((s, e, k + 1) for k, s, e in base)
    at, out = 0, []
    for i, m in enumerate(_WORD.finditer(text)):
        word = m[0]
        if not _MARKED.search(word):
            continue
        core = word.strip(_EDGE_JUNK)
        if not core:
            continue
        start = m.start() + word.index(core)
        end = start + len(core)
        while at < len(spans) and spans[at][1] <= start:
            at += 1
        label = 0
        for s, e, k in spans[at : at + 4]:
            if s < end and start < e:
                label = label or k
        out.append((i, start, end, label))
    return out


_FEATURES = 29


def _quad(core: str) -> bool:
    return bool(_QUAD.match(core)) and all(int(p) <= 255 for p in core.split("."))


def _shape(core: str, before: str) -> int:
    """1 for a plus and digits, 2 for three digits in brackets, 3 for three and four digits, else 0."""
    if core[0] == "+" and core[1:] and _NUMERIC.issuperset(core[1:]):
        return 1
    if before == "(" and len(core) == 3 and _NUMERIC.issuperset(core):
        return 2
    return 3 if _LOCAL_NUMBER.match(core) else 0


def _features(core: str, before: str, label: int, near: tuple[int, int]) -> list[float]:
    """near: shapes of the words before and after if they are nodes too."""
    d = _digits(core)
    n = len(d)
    letters = any(c.isalpha() for c in core)
    quad = _quad(core)
    plain = n > 0 and all(c in "0123456789 -" for c in core)
    card = plain and 13 <= n <= 19 and luhn(d)
    return [
        1.0, float(label == 1), float(label == 2), float(label == 3), float(label == 4), float("@" in core and "." in core.rpartition("@")[2]),
        float("@" in core), float(quad), float(card), float(plain and 13 <= n <= 19 and not card), float(n == 0), float(1 <= n <= 4),
        float(5 <= n <= 8), float(9 <= n <= 12), float(n > 19), float(letters), float(plain), float(core.startswith("+")), float(core.count(".") == 3), float(core.count("-") >= 2),
        float(before == "("), float(bool(_LOCAL_NUMBER.match(core))), float(n == 3),
        *[float(shape == s) for shape in near for s in (1, 2, 3)],
    ]


def _edges(text: str, nodes: list[tuple[int, int, int, int]]) -> list[tuple[int, int, int]]:
    """(i, j, type): 0 neighbouring words, 1 the same value, 2 the same leading six digits.

    The n-th word of a value is tied to the one before it and to the one 2, 4, 8, .. before it, by the largest power of two
    that divides n, so that any two of them are a few steps apart however often the value occurs; and all are tied to the
    first one in a base span, if there is one.
    """
    out = []
    same: dict[str, list[int]] = {}
    alike: dict[str, int] = {}
    for j, (w, s, e, _) in enumerate(nodes):
        if j and nodes[j - 1][0] == w - 1:
            out.append((j - 1, j, 0))
        core = text[s:e]
        d = _digits(core)
        key = core.lower() if "@" in core or _quad(core) else d if len(d) >= 6 else ""
        if not key:
            continue
        before = same.setdefault(key, [])
        if before:
            n = len(before)
            out += [(before[n - step], j, 1) for step in sorted({1, n & -n})]
        elif len(d) >= 6 and d[:6] in alike:
            out.append((alike[d[:6]], j, 2))
        before.append(j)
        if len(d) >= 6:
            alike[d[:6]] = j
    tied = {(i, j) for i, j, t in out if t == 1}
    for own in same.values():
        known = next((j for j in own if nodes[j][3]), None)
        if known is not None:
            out += [(known, j, 1) for j in own if j != known and (known, j) not in tied and (j, known) not in tied]
    return out


def graph(text: str, base: list[tuple[int, int, int]]):
    nodes = _nodes(text, base)
    shapes = {i: _shape(text[s:e], text[s - 1 : s]) for i, s, e, _ in nodes}
    rows = [_features(text[s:e], text[s - 1 : s], k, (shapes.get(i - 1, 0), shapes.get(i + 1, 0))) for i, s, e, k in nodes]
    x = np.array(rows, float).reshape(-1, _FEATURES)
    return nodes, x, np.array(_edges(text, nodes), int).reshape(-1, 3)


def _training_texts(seed: int = 7, n: int = 500) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Seeded sequences with true spans: values alone, repeated, side by side, written without their marks, and numbers that are none."""
    rng = np.random.default_rng(seed)
    pick = lambda k: "".join(map(str, rng.integers(0, 10, k)))

    def card() -> str:
        d = "4" + pick(14)
        return d + next(c for c in "0123456789" if luhn(d + c))

    def value(kind: int) -> str:
        if kind == 0:
            return f"user{rng.integers(100)}@mail{rng.integers(9)}.example.com"
        if kind == 1:
            return ".".join(str(v) for v in rng.integers(1, 255, 4))
        if kind == 2:
            return card()
        return f"+1{pick(10)}" if rng.random() < 0.4 else f"+1 ({pick(3)}) {pick(3)}-{pick(4)}"

    texts = []
    for _ in range(n):
        parts: list[tuple[str, int]] = []
        kind = int(rng.integers(4))
        v = value(kind)
        for _ in range(int(rng.integers(1, 4))):
            parts.append((v, kind))
            if kind == 2 and rng.random() < 0.4:
                parts.append((card() if rng.random() < 0.5 else v, kind))
            if kind == 3 and rng.random() < 0.6:
                parts.append((card(), 2))
            elif kind == 3 and " " not in v and rng.random() < 0.5:
                parts += [("at", -1), (v[1:], kind)]
            parts.append((str(rng.choice(["of", "then", "was", "near"])), -1))
        for _ in range(int(rng.integers(0, 5))):
            noise = [pick(int(rng.integers(1, 9))), pick(int(rng.integers(9, 13))), pick(int(rng.integers(20, 30))), "9" + pick(12) + "x7", f"v{pick(1)}.{pick(2)}", "1999", f"{pick(3)}.{pick(3)}", "@here", f"{pick(4)}-{pick(2)}-{pick(2)}", f"({pick(3)})", f"{pick(3)}-{pick(4)}", f"+{pick(1)}"]
            parts += [(noise[int(rng.integers(len(noise)))], -1), ("and", -1)]
        text, spans = "", []
        for w, k in parts:
            if k >= 0:
                spans.append((k, len(text), len(text) + len(w)))
            text += w + " "
        texts.append((text, spans))
    return texts


@lru_cache(maxsize=1)
def fitted(steps: int = 1000, rate: float = 1.0, decay: float = 2e-4) -> tuple[np.ndarray, np.ndarray]:
    """(unary weights, pair potentials by edge type) that maximise the pseudo-likelihood of the seeded sequences."""
    xs, ys, es, shift = [], [], [], 0
    for text, spans in _training_texts():
        nodes, x, e = graph(text, base_spans(text))
        truth = [next((k + 1 for k, a, b in spans if a < end and start < b), 0) for _, start, end, _ in nodes]
        xs.append(x)
        ys += truth
        es.append(e + [shift, shift, 0])
        shift += len(nodes)
    x, y, e = np.concatenate(xs), np.array(ys), np.concatenate(es)
    w, pair = np.zeros((_FEATURES, _N)), np.zeros((3, _N, _N))
    i = np.concatenate([e[:, 0], e[:, 1]])
    j = np.concatenate([e[:, 1], e[:, 0]])
    t = np.concatenate([e[:, 2], e[:, 2]])
    hot = np.eye(_N)[y]
    for _ in range(steps):
        score = x @ w
        np.add.at(score, i, pair[t, y[j]])
        p = np.exp(score - score.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        miss = (hot - p) / len(y)
        w += rate * 4 * (x.T @ miss - decay * w)
        g = np.zeros_like(pair)
        np.add.at(g, (t, y[j]), miss[i])
        pair += rate * 4 * ((g + g.transpose(0, 2, 1)) / 2 - decay * pair)
    return w, pair


def marginals(x: np.ndarray, e: np.ndarray, w: np.ndarray, pair: np.ndarray, tolerance: float = 1e-3) -> np.ndarray:
    """Label probabilities by damped loopy message passing, until no message changes by more than the tolerance.

    Words of base spans are observed: their labels are certain. Repeats of a value are a logarithm of their number apart, so
    rounds end at 24 and 8 more for each doubling of the nodes.
    """
    unary = x @ w
    unary[:, 1:_N] += 30 * x[:, 1:_N]  # the features that tell the base label
    if len(e):
        i = np.concatenate([e[:, 0], e[:, 1]])
        j = np.concatenate([e[:, 1], e[:, 0]])
        back = np.concatenate([np.arange(len(e)) + len(e), np.arange(len(e))])
        pot = pair[np.concatenate([e[:, 2], e[:, 2]])]
        msg = np.zeros((len(i), _N))  # from i to j, in logs
        for _ in range(24 + 8 * len(x).bit_length()):
            total = unary.copy()
            np.add.at(total, j, msg)
            out = (total[i] - msg[back])[:, :, None] + pot
            top = out.max(1)
            new = top + np.log(np.exp(out - top[:, None, :]).sum(1))
            new = 0.5 * msg + 0.5 * (new - new.max(1, keepdims=True))
            moved = np.abs(new - msg).max()
            msg = new
            if moved <= tolerance:
                break
        np.add.at(unary, j, msg)
    p = np.exp(unary - unary.max(1, keepdims=True))
    return p / p.sum(1, keepdims=True)


def added_spans(text: str, base: list[tuple[int, int, int]], w: np.ndarray, pair: np.ndarray) -> list[tuple[int, int, int]]:
    """Spans of words that the field labels and the patterns missed."""
    nodes, x, e = graph(text, base)
    free = [n for n, (_, _, _, k) in enumerate(nodes) if not k]
    if not free:
        return []
    p = marginals(x, e, w, pair)
    best = p.argmax(1)
    spans: list[list[int]] = []
    words: list[int] = []
    for n in free:
        if not best[n] or p[n, best[n]] < 0.5:
            continue
        word, start, end, _ = nodes[n]
        kind = int(best[n]) - 1
        if KINDS[kind] == "phone" and spans and spans[-1][0] == kind and words[-1] == word - 1:
            spans[-1][2], words[-1] = end, word  # a number written as several words
            continue
        spans.append([kind, start - (KINDS[kind] == "phone" and text[start - 1 : start] == "+"), end])
        words.append(word)
    return [(k, s, e) for k, s, e in spans if KINDS[k] != "phone" or 9 <= len(_digits(text[s:e])) <= 15]


def find(text: str | None, model=None) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, all spans), each by kind and start."""
    if not text or not _MARKED.search(text):
        return [], []
    base = base_spans(text)
    extra = added_spans(text, base, *(model or fitted()))
    return base, sorted({*base, *extra})


SPAN = "array<struct<kind:int,start:int,end:int>>"


def scan(docs: DataFrame, text: str = "text", keep=("doc_id",)) -> DataFrame:
    """The kept columns with pii_base and pii_spans, arrays of (kind, start, end)."""
    model = fitted()
    rows = docs.select(*keep, F.col(text).cast("string").alias("pii_text"))
    kind = pa.list_(pa.struct([("kind", pa.int32()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        as_rows = lambda spans: [{"kind": k, "start": s, "end": e} for k, s, e in spans]
        for batch in slices(batches):
            found = [find(t, model) for t in batch.column(batch.num_columns - 1).to_pylist()]
            columns = [pa.array([as_rows(f[i]) for f in found], kind) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *columns], names=[*batch.schema.names[:-1], "pii_base", "pii_spans"])

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    return rows.mapInArrow(run, f"{kept}, pii_base {SPAN}, pii_spans {SPAN}")


def mask(text: str, spans: list[tuple[int, int, int]]) -> str:
    """The text with each run of overlapping spans replaced by the kind of its first span in brackets."""
    out, end = [], 0
    for k, s, e in sorted(spans, key=lambda x: (x[1], x[0])):
        if s >= end:
            out += [text[end:s], f"[{KINDS[k].upper()}]"]
        end = max(end, e)
    return "".join(out) + text[end:]
