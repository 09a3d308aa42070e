"""Main text of HTML pages from flat text blocks.

A page becomes a flat list of text blocks. Each has its word count and link density, those of the blocks before and
after it, and whether it stands in an article, in a container for furniture, or is a heading. A decision tree grown on
the small labelled table below keeps or drops each block.

Defined results: null and empty pages give the empty text; unclosed, misnested and cut-off markup is read as far as it
goes; pages of any length are read whole; repeated rows give repeated rows; an empty table gives no rows; other columns
pass through.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import slices

# Fixed lists of HTML element names.
RAW = frozenset("script style noscript template svg iframe textarea title".split())
#: Raw elements that run to the end of the page if they aren't closed; of others only the tag is skipped.
_TO_THE_END = ("script", "style")
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body button caption dd details dialog div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hr html label legend li main menu nav ol option p pre section select summary table tbody "
    "td tfoot th thead tr ul".split()
)
FURNITURE = frozenset("nav header footer aside form button select option menu dialog head label fieldset legend".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 header".split())
#: Words in class, id and role that mark furniture (fixed list).
HINTS = frozenset(
    "ad ads advert adverts advertisement banner sponsor sponsored promo promotion cookie cookies consent gdpr notice alert popup modal overlay "
    "nav navbar navigation menu breadcrumb breadcrumbs header masthead footer sidebar widget related recommended share sharing social "
    "comment comments commentlist respond reply replies disqus newsletter subscribe subscription signup login search form pagination pager "
    "skip toolbar copyright legal disclaimer tags contentinfo complementary".split()
)

#: Words that may stand beside them in a name; any other word makes it a name of something else (fixed list).
PLAIN_WORDS = frozenset(
    "area bar block body bottom box btn button buttons center col column container content cta empty fixed footer footers global group head heading holder icon "
    "icons inner item items js l label left link links list lists m main mini mobile module nav outer page panel post primary right row secondary section site "
    "slot small sticky text the title top ul unit widget widgets wrap wrapper wrappers".split()
)

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']++|\"[^\"<]*+\"|'[^'<]*+'|[\"'])*+)(?:>|\Z)", re.S
)
_HINTED = re.compile(r"""(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
_PIECES = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")


#: Names that begin so tell of a page's layout, not of the element.
_LAYOUT = ("has-", "with-", "no-", "without-", "is-")


def _hinted(attributes: str, article: bool) -> bool:
    """Whether class, id or role name furniture and nothing else; a header inside an article holds its title and is none."""
    if not attributes or "=" not in attributes:
        return False
    for m in _HINTED.finditer(attributes):
        for name in (m[1] or m[2] or m[3] or "").split():
            if name.lower().startswith(_LAYOUT):
                continue
            words = {w.lower() for w in _PIECES.findall(name)}
            if words & HINTS - ({"header"} if article else set()) and words <= HINTS | PLAIN_WORDS:
                return True
    return False


def _raw_end(page: str, name: str, at: int) -> int:
    """Where an element of raw text ends that begins before ``at``; pictures may be nested."""
    tag = re.compile(rf"<(/?){re.escape(name)}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.I)
    depth = 1
    for m in tag.finditer(page, at):
        if m[1]:
            depth -= 1
        elif name == "svg" and not m[0].endswith("/>"):
            depth += 1
        if not depth:
            return m.end()
    return len(page) if name in _TO_THE_END else at


def blocks(page: str) -> list[tuple[str, int, int, bool, bool, bool]]:
    """(text, words, words in links, in an article, in furniture, heading) in page order.

    A form is furniture unless it holds half of the page's words or more.
    """
    out: list[tuple[str, int, int, bool, bool, bool, tuple[int, ...]]] = []
    stack: list[tuple[str, bool, bool, tuple[int, ...]]] = []  # name, in an article, in furniture, forms
    parts: list[str] = []
    linked: list[str] = []
    links = heading = forms = 0

    def flush() -> None:
        nonlocal parts, linked
        if parts:
            words = "".join(parts).split()
            if words:
                _, article, furniture, within = stack[-1] if stack else ("", False, False, ())
                out.append((" ".join(words), len(words), len("".join(linked).split()), article, furniture, heading > 0, within))
        parts, linked = [], []

    at = 0
    while at < len(page):
        m = _TOKEN.search(page, at)
        text = html.unescape(page[at : m.start()] if m else page[at:])
        if text:
            parts.append(text)
            if links:
                linked.append(text)
        if not m:
            break
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            if name in BLOCK:
                flush()
            if name == "a":
                links = max(0, links - 1)
                linked.append(" ")
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None)
            if depth is not None:
                for x, *_ in stack[depth:]:
                    heading -= x in HEADINGS and x != "header"
                del stack[depth:]
            continue
        if name in RAW:
            parts.append(" ")
            if not (name == "svg" and m[3].endswith("/")):
                at = _raw_end(page, name, at)
            continue
        if name == "a":
            links += 1
        if name == "br":
            parts.append(" ")
        if name in BLOCK:
            flush()
            while stack and stack[-1][0] == "p":
                stack.pop()
        if name in VOID or m[3].endswith("/"):
            continue
        if name in BLOCK:
            _, article, furniture, within = stack[-1] if stack else ("", False, False, ())
            opens = name in ("article", "main")
            if name == "form":
                forms += 1
                within = (*within, forms)[-8:]  # forms don't nest in valid pages
            else:
                furniture = furniture or (name in FURNITURE and not (article and name == "header"))
            furniture = furniture or (name not in ("body", "html") and _hinted(m[3], article))
            stack.append((name, article or opens, furniture, within))
            heading += name in HEADINGS and name != "header"
    flush()
    held: dict[int, int] = {}
    for block in out:
        for form in block[6]:
            held[form] = held.get(form, 0) + block[1]
    half = sum(block[1] for block in out) / 2
    return [(*block[:4], block[4] or any(held[form] < half for form in block[6]), block[5]) for block in out]


#: words, link density, words before, link density before, words after, link density after, in an article, in furniture, heading: main text or not.
LABELLED = (
    (42, 0.0, 38, 0.0, 55, 0.0, 1, 0, 0, 1), (1, 0.0, 60, 0.0, 44, 0.0, 1, 0, 0, 1), (3, 0.0, 9, 0.0, 0, 0.0, 1, 0, 0, 1), (9, 0.0, 4, 1.0, 70, 0.0, 1, 0, 1, 1),
    (6, 0.0, 0, 0.0, 30, 0.0, 1, 0, 1, 1), (120, 0.02, 9, 0.0, 80, 0.0, 1, 0, 0, 1), (15, 0.2, 40, 0.0, 12, 0.0, 1, 0, 0, 1), (2, 0.0, 2, 0.0, 3, 0.0, 1, 0, 0, 1),
    (30, 0.5, 50, 0.0, 60, 0.0, 1, 0, 0, 1), (4, 1.0, 30, 0.0, 30, 0.0, 1, 0, 0, 1), (500, 0.0, 0, 0.0, 0, 0.0, 1, 0, 0, 1), (12, 0.0, 3, 1.0, 14, 0.0, 1, 0, 0, 1),
    (7, 0.0, 90, 0.0, 11, 0.0, 1, 0, 0, 1), (25, 0.1, 8, 0.0, 4, 1.0, 1, 0, 0, 1), (60, 0.0, 2, 1.0, 9, 0.3, 1, 0, 0, 1), (1, 0.0, 1, 0.0, 1, 0.0, 1, 0, 0, 1),
    (10, 0.0, 60, 0.0, 0, 0.0, 1, 0, 0, 1), (7, 0.0, 4, 1.0, 0, 0.0, 1, 0, 0, 1), (16, 0.4, 20, 0.0, 0, 0.0, 1, 0, 0, 1), (12, 0.0, 0, 0.0, 2, 1.0, 1, 0, 0, 1),
    (3, 1.0, 3, 1.0, 2, 1.0, 1, 0, 0, 1), (5, 0.8, 8, 0.9, 6, 1.0, 1, 0, 0, 1), (6, 0.0, 6, 0.0, 3, 1.0, 1, 0, 0, 1), (14, 0.7, 60, 0.1, 4, 1.0, 1, 0, 0, 1),
    (2, 0.0, 1, 1.0, 2, 1.0, 1, 0, 0, 1), (20, 0.9, 2, 1.0, 18, 0.9, 1, 0, 0, 1), (9, 0.0, 5, 0.0, 0, 0.0, 1, 0, 1, 1), (1, 1.0, 40, 0.0, 1, 1.0, 1, 0, 0, 1),
    (8, 0.0, 40, 0.0, 35, 0.0, 1, 1, 0, 0), (45, 0.0, 30, 0.0, 30, 0.0, 1, 1, 0, 0), (3, 1.0, 40, 0.0, 2, 1.0, 1, 1, 0, 0), (20, 0.1, 60, 0.0, 25, 0.1, 1, 1, 0, 0),
    (90, 0.0, 70, 0.0, 6, 0.5, 1, 1, 0, 0), (5, 0.0, 90, 0.0, 40, 0.0, 1, 1, 1, 0), (2, 0.0, 50, 0.0, 60, 0.0, 1, 1, 0, 0), (33, 0.0, 2, 1.0, 29, 0.0, 1, 1, 0, 0),
    (1, 1.0, 1, 1.0, 1, 1.0, 0, 1, 0, 0), (2, 1.0, 0, 0.0, 1, 1.0, 0, 1, 0, 0), (9, 0.0, 1, 1.0, 12, 0.0, 0, 1, 0, 0), (14, 0.0, 60, 0.0, 0, 0.0, 0, 1, 0, 0),
    (60, 0.0, 5, 0.0, 30, 0.0, 0, 1, 0, 0), (25, 0.3, 70, 0.0, 2, 1.0, 0, 1, 0, 0), (4, 0.0, 2, 1.0, 8, 0.0, 0, 1, 1, 0), (120, 0.0, 80, 0.0, 90, 0.0, 0, 1, 0, 0),
    (1, 1.0, 2, 1.0, 3, 1.0, 0, 0, 0, 0), (3, 1.0, 1, 1.0, 40, 0.0, 0, 0, 0, 0), (5, 0.8, 60, 0.0, 4, 1.0, 0, 0, 0, 0), (2, 0.0, 1, 1.0, 2, 1.0, 0, 0, 0, 0),
    (6, 0.0, 2, 1.0, 3, 0.7, 0, 0, 0, 0), (8, 0.5, 4, 0.5, 0, 0.0, 0, 0, 0, 0), (12, 0.6, 30, 0.1, 5, 0.9, 0, 0, 0, 0), (4, 0.0, 3, 0.0, 2, 1.0, 0, 0, 0, 0),
    (7, 0.0, 6, 0.0, 0, 0.0, 0, 0, 0, 0), (20, 0.9, 2, 1.0, 20, 0.9, 0, 0, 0, 0), (3, 0.0, 0, 0.0, 2, 1.0, 0, 0, 1, 0), (25, 0.7, 80, 0.0, 3, 1.0, 0, 0, 0, 0),
    (40, 0.0, 35, 0.0, 50, 0.0, 0, 0, 0, 1), (80, 0.05, 3, 1.0, 60, 0.0, 0, 0, 0, 1), (22, 0.0, 45, 0.0, 40, 0.0, 0, 0, 0, 1), (6, 0.0, 50, 0.0, 60, 0.0, 0, 0, 0, 1),
    (5, 0.0, 2, 1.0, 70, 0.0, 0, 0, 1, 1), (8, 0.0, 60, 0.0, 55, 0.0, 0, 0, 1, 1), (150, 0.1, 20, 0.0, 4, 1.0, 0, 0, 0, 1), (35, 0.2, 90, 0.0, 5, 0.5, 0, 0, 0, 1),
    (41, 0.0, 40, 0.0, 2, 1.0, 0, 0, 0, 1), (38, 0.0, 2, 1.0, 40, 0.0, 0, 0, 0, 1), (30, 0.0, 25, 0.0, 1, 1.0, 0, 0, 0, 1), (24, 0.0, 3, 1.0, 2, 1.0, 0, 0, 0, 1),
    (28, 0.0, 0, 0.0, 0, 0.0, 0, 0, 0, 1), (18, 0.0, 70, 0.0, 3, 0.0, 0, 0, 0, 1), (2, 0.0, 60, 0.0, 40, 0.0, 0, 0, 0, 1), (11, 0.0, 4, 0.0, 48, 0.0, 0, 0, 1, 1),
    (3, 0.0, 28, 0.9, 30, 0.95, 0, 0, 0, 0), (5, 0.0, 26, 1.0, 24, 1.0, 0, 0, 0, 0), (2, 0.0, 0, 0.0, 40, 0.9, 0, 0, 0, 0), (6, 0.0, 2, 1.0, 35, 0.8, 0, 0, 0, 0),
    (9, 0.0, 12, 1.0, 14, 1.0, 0, 0, 0, 0), (10, 0.0, 30, 0.9, 26, 0.95, 0, 0, 0, 0), (14, 0.0, 18, 1.0, 20, 1.0, 0, 0, 0, 0), (17, 0.0, 9, 1.0, 8, 1.0, 0, 0, 0, 0),
    (22, 0.4, 5, 0.9, 6, 1.0, 0, 0, 0, 0), (8, 0.0, 7, 0.9, 30, 0.85, 0, 0, 1, 0), (12, 0.0, 25, 0.8, 27, 0.9, 0, 0, 1, 0), (4, 0.0, 33, 0.9, 50, 0.9, 0, 0, 1, 0),
    (9, 0.0, 40, 0.0, 35, 0.1, 0, 0, 0, 1), (11, 0.1, 60, 0.0, 52, 0.0, 0, 0, 0, 1), (14, 0.0, 50, 0.0, 45, 0.05, 0, 0, 0, 1), (16, 0.2, 70, 0.05, 40, 0.0, 0, 0, 0, 1),
    (24, 0.45, 80, 0.0, 70, 0.02, 0, 0, 0, 1), (3, 0.0, 70, 0.02, 28, 0.0, 0, 0, 0, 1), (4, 0.0, 55, 0.0, 25, 0.0, 0, 0, 0, 1), (13, 0.0, 9, 0.0, 10, 0.0, 0, 0, 0, 1),
    (65, 0.0, 14, 1.0, 12, 1.0, 0, 0, 0, 1), (48, 0.1, 20, 0.9, 3, 1.0, 0, 0, 0, 1), (33, 0.0, 6, 1.0, 15, 0.9, 0, 0, 0, 1), (90, 0.02, 30, 0.9, 30, 0.9, 0, 0, 0, 1),
    (3, 1.0, 4, 0.0, 30, 0.0, 1, 0, 0, 1), (5, 0.8, 2, 0.0, 10, 0.0, 1, 0, 0, 1), (1, 1.0, 0, 0.0, 60, 0.0, 1, 0, 0, 1), (2, 1.0, 12, 0.2, 0, 0.0, 1, 0, 0, 1),
    (18, 0.6, 0, 0.0, 4, 0.0, 1, 0, 1, 1), (25, 1.0, 14, 0.5, 33, 0.1, 1, 0, 0, 1), (4, 0.0, 40, 1.0, 45, 1.0, 1, 0, 0, 1), (12, 0.3, 25, 0.9, 9, 0.9, 1, 0, 1, 1),
    (6, 0.9, 45, 0.0, 50, 0.0, 0, 0, 0, 0), (12, 1.0, 70, 0.0, 20, 0.1, 0, 0, 0, 0), (30, 0.8, 60, 0.0, 60, 0.0, 0, 0, 0, 0), (4, 1.0, 60, 0.0, 40, 0.0, 0, 0, 0, 0),
    (4, 0.0, 3, 1.0, 6, 0.0, 0, 0, 0, 0), (6, 0.2, 5, 1.0, 9, 0.3, 0, 0, 0, 0), (3, 0.0, 2, 0.0, 5, 0.0, 0, 0, 0, 0), (7, 0.0, 4, 0.0, 6, 0.0, 0, 0, 0, 0),
    (5, 0.0, 8, 0.2, 3, 0.0, 0, 0, 0, 0), (4, 0.0, 24, 1.0, 7, 0.0, 0, 0, 0, 0), (6, 0.0, 26, 0.9, 32, 0.0, 0, 0, 1, 1), (5, 0.1, 3, 1.0, 41, 0.05, 0, 0, 0, 1),
    (9, 0.0, 6, 1.0, 5, 0.9, 0, 0, 0, 0), (11, 0.0, 30, 1.0, 2, 0.0, 0, 0, 0, 0), (19, 0.0, 44, 0.0, 3, 1.0, 0, 0, 0, 1), (10, 0.0, 52, 0.0, 4, 1.0, 0, 0, 0, 1),
    (6, 0.0, 70, 1.0, 55, 1.0, 0, 0, 0, 0), (9, 0.0, 45, 0.9, 60, 0.95, 0, 0, 0, 0), (8, 0.0, 50, 1.0, 3, 1.0, 0, 0, 0, 0), (10, 0.0, 2, 1.0, 64, 0.9, 0, 0, 0, 0),
    (7, 0.0, 0, 0.0, 80, 1.0, 0, 0, 0, 0), (12, 0.0, 58, 0.9, 48, 0.8, 0, 0, 0, 0), (3, 0.0, 47, 0.0, 66, 0.0, 0, 0, 0, 1), (8, 0.1, 38, 0.0, 59, 0.1, 0, 0, 0, 1),
    (12, 0.0, 64, 0.0, 5, 1.0, 0, 0, 0, 1), (9, 0.0, 75, 0.05, 6, 0.8, 0, 0, 0, 1), (11, 0.0, 43, 0.0, 30, 0.9, 0, 0, 0, 1), (8, 0.0, 90, 0.0, 12, 1.0, 0, 0, 0, 1),
    (3, 0.0, 60, 0.0, 0, 0.0, 0, 0, 0, 0), (4, 0.0, 45, 0.0, 2, 1.0, 0, 0, 0, 0), (5, 0.2, 80, 0.0, 3, 0.3, 0, 0, 0, 0), (2, 0.0, 30, 0.0, 4, 0.0, 0, 0, 0, 0),
    (6, 0.0, 12, 0.0, 5, 0.0, 0, 0, 0, 0), (3, 0.0, 11, 0.0, 12, 0.0, 0, 0, 0, 0), (5, 0.0, 19, 0.0, 0, 0.0, 0, 0, 0, 0), (1, 0.0, 100, 0.0, 6, 0.0, 0, 0, 0, 0),
    (6, 0.0, 5, 0.0, 60, 0.0, 0, 1, 1, 0), (8, 0.0, 4, 1.0, 45, 0.1, 0, 1, 0, 0), (10, 0.0, 70, 0.0, 40, 0.0, 0, 1, 0, 0), (9, 0.0, 50, 0.0, 20, 0.0, 0, 1, 0, 0),
    (5, 0.0, 40, 0.0, 10, 0.0, 0, 1, 0, 0), (12, 0.1, 90, 0.05, 30, 0.0, 0, 1, 0, 0), (8, 0.0, 44, 0.0, 8, 0.5, 0, 1, 0, 0), (11, 0.0, 25, 0.0, 50, 0.0, 0, 1, 0, 0),
)


def grow(rows, depth: int = 8):
    """A decision tree by Gini impurity: a label, or (feature, cut, at most the cut, above it)."""
    labels = [r[-1] for r in rows]
    majority = int(2 * sum(labels) >= len(labels))
    if depth == 0 or len(set(labels)) == 1:
        return majority
    best = None
    for f in range(len(rows[0]) - 1):
        values = sorted({r[f] for r in rows})
        for low, high in zip(values, values[1:]):
            cut = (low + high) / 2
            sides = [[r[-1] for r in rows if (r[f] <= cut) == side] for side in (True, False)]
            impurity = sum(2 * sum(s) * (len(s) - sum(s)) / len(s) for s in sides)
            if best is None or impurity < best[0] - 1e-12:
                best = (impurity, f, cut)
    if best is None:
        return majority
    _, f, cut = best
    return f, cut, grow([r for r in rows if r[f] <= cut], depth - 1), grow([r for r in rows if r[f] > cut], depth - 1)


@lru_cache(maxsize=1)
def tree():
    return grow(LABELLED)


def decide(node, row) -> int:
    while not isinstance(node, int):
        f, cut, low, high = node
        node = low if row[f] <= cut else high
    return node


def main_text(page: str | None, model=None) -> str:
    """Kept blocks in page order, joined by an empty line."""
    if not page:
        return ""
    model = model or tree()
    found = blocks(page)
    size = [(w, k / w) for _, w, k, _, _, _ in found]
    kept = []
    for i, (text, w, _, article, furniture, heading) in enumerate(found):
        before = size[i - 1] if i else (0, 0.0)
        after = size[i + 1] if i + 1 < len(found) else (0, 0.0)
        if decide(model, (*size[i], *before, *after, int(article), int(furniture), int(heading))):
            kept.append(text)
    return "\n\n".join(kept)


def extract(pages: DataFrame, source: str = "html", keep=("page_id", "url")) -> DataFrame:
    """The kept columns with text and n_chars, its code points."""
    model = tree()
    rows = pages.select(*keep, F.col(source).cast("string").alias("html_source"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = [main_text(t, model) for t in batch.column(batch.num_columns - 1).to_pylist()]
            columns = [pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *columns], names=[*batch.schema.names[:-1], "text", "n_chars"])

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    return rows.mapInArrow(run, f"{kept}, text string, n_chars long")
