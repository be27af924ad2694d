"""op10: against a plain parser on whole tables, its thresholds, and odd or hostile pages."""

import time
from html.parser import HTMLParser

import pytest

from depviews.llm import html
from depviews.llm.common import table

SF = "/root/testdata/sf0.01"


class Article(HTMLParser):
    """The article's blocks, by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.lines, self.text, self.depth = [], "", 0

    def flush(self):
        if self.depth and self.text.split():
            self.lines.append(" ".join(self.text.split()))
        self.text = ""

    def handle_starttag(self, tag, attrs):
        if tag in ("article", "p", "h1", "div", "ul", "li"):
            self.flush()
        self.depth += tag == "article"
        self.text += " " * (tag == "br")

    def handle_endtag(self, tag):
        if tag in ("article", "p", "h1", "div", "ul", "li"):
            self.flush()
        self.depth -= tag == "article"

    def handle_data(self, data):
        self.text += data


def test_every_page_against_a_plain_parser(spark):
    pages = table(spark, SF, "pages")
    got = {r.page_id: r for r in html.op10(spark, SF).collect()}
    rows = pages.collect()
    assert len(got) == len(rows)
    for r in rows:
        p = Article()
        p.feed(r.html or "")
        p.flush()
        want = "\n\n".join(p.lines)
        assert (got[r.page_id].text, got[r.page_id].n_chars, got[r.page_id].url) == (want, len(want), r.url)


def test_blocks_by_definition():
    import random

    random.seed(3)
    for _ in range(300):
        n, window = random.randrange(0, 30), random.choice([1, 2, 3, 5])
        w = [random.choice([0, 0, 0, 1, 5, 80, 400]) for _ in range(n)]
        held = [random.random() < 0.2 for _ in range(n)]
        sums = [sum(w[i : i + window]) for i in range(n)]
        mean = sum(a * b for a, b in zip(w, sums)) / (sum(w) or 1)
        dive = [sums[i] <= (0 if held[i] or i + window > n else 0.02 * mean) for i in range(n)]
        want, i = [], 0
        while i < n:
            if dive[i] or not w[i]:
                i += 1
                continue
            j = i
            while j < n and not dive[j]:
                j += 1
            if max(sums[i:j]) >= 0.3 * mean:
                want.append((i, j))
            i = j
        assert html.blocks([float(x) for x in w], held, window, 0.3, 0.02) == want


def test_the_window_and_thresholds_decide():
    menu = "<ul><li><a href=a>A</a></li><li><a href=b>B</a></li></ul>"
    page = f"<div><p>{'long text ' * 40}</p></div>{menu}<p>Short note.</p>"
    assert html.main_text(page, window=3).endswith("A\n\nB\n\nShort note.")
    assert "Short note." not in html.main_text(page, window=1)
    assert html.main_text(page, window=1, surge=0.0).endswith("Short note.")
    plain = "<p>" + "word " * 300 + "</p>" + "".join(f"<div>item {i}</div>" for i in range(9)) + "<p>" + "more " * 300 + "</p>"
    assert "item 3" not in html.main_text(plain) and "item 3" in html.main_text(plain, dive=0.0)


@pytest.mark.parametrize(
    "page, text",
    [
        ('<article><div class="article-header"><h1>Title</h1></div><p>One.</p></article>', "Title|One."),
        ('<article><p>One.</p><section class="related-work"><h2>Related</h2><p>Two.</p></section></article>', "One.|Related|Two."),
        ('<div><p>One.</p><p><a href="x">One link</a></p></div>', "One.|One link"),
        (f'<article><a href="x">Teaser</a><p>Short teaser</p></article><div><p>{"word " * 50}</p><p>{"word " * 150}</p></div>', f'{("word " * 50).strip()}|{("word " * 150).strip()}'),
        (f'<div>An unmarked advert of some words</div><article><p>{"word " * 30}</p><p>End.</p></article><div>Imprint</div>', f'{("word " * 30).strip()}|End.'),
        (f'<article><p>{"word " * 400}</p><div class="ad"><p>a</p><p>b</p><p>c</p><p>d</p></div><p>x</p><p>y</p><p>z</p></article>', f'{("word " * 400).strip()}|x|y|z'),
        ('<p>a &lt;b&gt; &#233;&nbsp;c<script>if (a < b) "</p>"</script> d<!-- no --></p><style>x', "a <b> é c d"),
        ('<div class="banner">Mark</div><article><div class="banner"><h1>Head</h1></div><p>One.</p></article>', "Head|One."),
    ],
)
def test_pages(page, text):
    assert html.main_text(page).split("\n\n") == text.split("|")


@pytest.mark.parametrize("piece", ["<script", '<a b=">" ', "<!--", "</", "<![CDATA[", '<a "', "<a b='>", "<p>", "< ", "<li>x", "<article>", "&amp;"])
def test_hostile_pages_take_linear_time(piece):
    t = time.perf_counter()
    html.main_text("<p>text</p>" + piece * (1_000_000 // len(piece)))
    assert time.perf_counter() - t < 20


def test_very_long_pages(spark):
    rows = [(1, "u", "<article>" + "<p>some words of text</p>" * 60_000 + "</article>"), (2, "u", "x" * 2_000_000), (None, None, "<p>a"), (None, None, "<p>a"), (3, "u", None)]
    got = html.extract(spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as text", "2 as n_chars")).collect()
    assert sorted((r.page_id or 0, r.n_chars) for r in got) == [(0, 1), (0, 1), (1, 60_000 * 20 - 2), (2, 2_000_000), (3, 0)]
