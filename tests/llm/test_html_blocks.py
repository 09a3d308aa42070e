from html.parser import HTMLParser

from odd import LONG

from lanecodec.llm import html_blocks


def test_tree_learns_its_table():
    assert all(html_blocks.decide(html_blocks.tree(), r[:-1]) == r[-1] for r in html_blocks.LABELLED)


def test_article_without_furniture():
    page = """<html><head><title>t</title><style>p{}</style></head><body><header>Site</header><nav><a href=/>Home</a></nav><div class="cookie-notice">We use cookies</div>
    <article><header><h1>Title &amp; more</h1></header><p>First&nbsp; one<br>two <b>bold</b><p>Be.<script>var a="</p>";</script><aside>See also</aside>
    <form><label>Mail</label><input><button>Go</button></form><ul><li><a href=x>cited</a></ul><section id="comments"><p>A reader says</p></section><p>Last</p></article>
    <div class="sidebar"><p>Other</p></div><footer>&copy; us</footer></body></html>"""
    assert html_blocks.main_text(page) == "Title & more\n\nFirst one two bold\n\nBe.\n\ncited\n\nLast"


def test_pages_without_an_article():
    words = " ".join(["plain"] * 40)
    page = f"<div id=menu><a>One</a> <a>Two</a></div><div><p>{words}</p><p>{words} end</p></div><div><a href=a>x</a> <a href=b>y</a></div>"
    assert html_blocks.main_text(page) == f"{words}\n\n{words} end"


def _features(node) -> set[int]:
    return set() if isinstance(node, int) else {node[0]} | _features(node[2]) | _features(node[3])


def _leaves(node, **known) -> set[int]:
    """The decisions that can be met with some flags known: article, furniture."""
    if isinstance(node, int):
        return {node}
    flag = {6: "article", 7: "furniture"}.get(node[0])
    sides = node[2:] if flag not in known else [node[2 if known[flag] <= node[1] else 3]]
    return set().union(*(_leaves(x, **known) for x in sides))


def test_neighbours_decide_outside_articles_and_flags_within():
    tree = html_blocks.tree()
    assert {0, 1, 2, 4} <= _features(tree) and {3, 5} & _features(tree)
    assert _leaves(tree, article=1, furniture=0) == {1} and _leaves(tree, furniture=1) == {0}
    assert _leaves(tree, article=0, furniture=0) == {0, 1}


def test_short_lines_among_links_and_among_prose():
    prose = "<p>" + " ".join(["plain"] * 45) + "</p>"
    links = "<p>" + " ".join(f"<a href=/{i}>a headline of six words here</a>" for i in range(8)) + "</p>"
    line = "<p>a line of eight words that stands here</p>"
    for filler, kept in ((links, False), (prose, True)):
        got = html_blocks.main_text(f"<div>{filler}{line}{filler}</div>")
        assert ("a line of eight words" in got) == kept and "headline" not in got


def test_layout_names_are_no_furniture():
    page = """<div class="page with-sidebar no-ads"><article><div class="entry-header"><h1>Title</h1></div><p>Text.</p>
    <div class="entry-meta comment-link">3 comments</div></article></div><div class="header">Site</div>"""
    assert html_blocks.main_text(page) == "Title\n\nText."


def test_raw_elements_forms_and_names():
    prose = " ".join(f"word{i}" for i in range(60))
    cases = {
        "<article><p>one two three</p><svg class='i'/><p>four five six</p></article>": "one two three\n\nfour five six",
        "<article><p>a</p><svg><svg><text>x</text></svg><text>y</text></svg><p>b</p></article>": "a\n\nb",
        "<title>open<article><p>text of it</p></article>": "text of it",
        "<article><p>Let <math><mi>x</mi></math> be a number</p></article>": "Let x be a number",
        "<article><p>see <object data=a>the plan</object></p></article>": "see the plan",
        f"<body><form id=page><nav><a>Home</a></nav><article><p>{prose}</p></article></form></body>": prose,
        f"<body><article><p>{prose}</p><form><p>Send us mail</p></form></article></body>": prose,
        f"<div class='social-history'><p>{prose}</p></div>": prose,
        f"<div class='social-links'><p>{prose}</p></div>": "",
        "<article><p>&not<b>in;</b> &am<!-- -->p; &lt;b&gt;</p></article>": "\u00acin; &amp; <b>",
    }
    for page, text in cases.items():
        assert html_blocks.main_text(page) == text, page


class _Plain(HTMLParser):
    """The blocks of an article by the library's parser, for pages of well-formed markup."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out, self.part, self.inside, self.skip = [], "", 0, []

    def flush(self):
        if self.part.split():
            self.out.append(" ".join(self.part.split()))
        self.part = ""

    def handle_starttag(self, tag, attrs):
        if tag == "br":
            self.part += " "
        if tag in html_blocks.BLOCK:
            self.flush()
        self.inside += tag == "article"
        if tag not in html_blocks.VOID and (self.skip or tag in ("nav", "footer", "aside", "script", "style", "form") or dict(attrs).get("class") == "ad"):
            self.skip.append(tag)

    def handle_endtag(self, tag):
        if tag in html_blocks.BLOCK:
            self.flush()
        self.inside -= tag == "article"
        if self.skip and tag == self.skip[-1]:
            self.skip.pop()

    def handle_data(self, data):
        if self.inside and not self.skip:
            self.part += data


def test_pages_equal_an_extractor_by_the_library(spark, sf_dir):
    for r in spark.read.parquet(f"{sf_dir}/../sf0.01/pages.parquet").collect():
        plain = _Plain()
        plain.feed(r.html or "")
        plain.close()
        assert html_blocks.main_text(r.html) == "\n\n".join(plain.out), r.page_id


def test_broken_markup():
    cases = {
        None: "", "": "", "<": "", "<article><p>a<!-- c": "a", '<article><p>un<a href="x>y': "uny", "<article><p title='a>b'>q": "q", "<article>a &am": "a &am", "<article><p>x<script>y": "x",
        "<article></p></div>a</article>": "a",
    }
    for page, text in cases.items():
        assert html_blocks.main_text(page) == text, page


def test_long_pages_take_linear_time():
    for page in ("<article><p>" + LONG, '<a "' * 50_000, "<!--" * 50_000, "<p>" * 50_000, "<" * 200_000, "&amp" * 50_000):
        html_blocks.main_text(page)


def test_odd_rows(spark):
    rows = [(1, None, None, "own"), (None, "u", "", "own"), (2, "u", "<article><p>a</p></article>", "own"), (2, "u", "<article><p>a</p></article>", "own")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_blocks.extract(pages)
    assert sorted((r.text, r.n_chars) for r in got.collect()) == [("", 0), ("", 0), ("a", 1), ("a", 1)]
    assert html_blocks.extract(pages.where("false")).count() == 0
