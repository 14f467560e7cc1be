"""HTML extraction against an independent parser, hand-made pages and broken ones."""

import time
from html.parser import HTMLParser

import pytest

from topsieve.llm import html_extract, registry
from topsieve.llm.html_labels import labelled_pages


class Article(HTMLParser):
    """What the standard library's parser finds inside <article>, a list of blocks."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.inside, self.blocks, self.now = False, [], ""

    def cut(self):
        if " ".join(self.now.split()):
            self.blocks.append(" ".join(self.now.split()))
        self.now = ""

    def handle_starttag(self, tag, attrs):
        if tag == "article":
            self.inside = True
        elif tag == "br":
            self.now += " "
        elif tag in ("p", "h1", "ul", "li", "div"):
            self.cut()

    def handle_endtag(self, tag):
        if tag in ("p", "h1", "ul", "li", "div", "article"):
            self.cut()
        self.inside = self.inside and tag != "article"

    def handle_data(self, data):
        if self.inside:
            self.now += data


def test_given_pages_against_another_parser(spark, small):
    folder = small.replace("0.001", "0.01")
    got = {r["page_id"]: r for r in registry.op1_html_extraction(spark, folder).collect()}
    rows = spark.read.parquet(f"{folder}/pages.parquet").collect()
    assert len(rows) == len(got)
    for r in rows:
        reference = Article()
        reference.feed(r["html"])
        reference.close()
        assert got[r["page_id"]]["text"] == "\n".join(reference.blocks)
        assert (got[r["page_id"]]["n_chars"], got[r["page_id"]]["url"]) == (len(got[r["page_id"]]["text"]), r["url"])


PAGE = """<html><head><title>t</title><style>p{}</style></head><body class="has-sidebar"><header><a href=/>Home</a> Site name</header>
<div id=menu><a href=1>a</a> <a href=2>b</a></div><div class="cookie-notice">We use cookies, please agree to all of them now.</div>
<div class="content"><article><h2>A  title &amp; more</h2><p>First para&shy;graph with <a href=x>a link</a> and<br>a break.<p>Second &lt;b&gt; one
<script>if (a < b) { x("</p>") }</script><aside>Not this, an aside of many words that nobody wants to read here at all</aside>
<form><label>Name</label><select><option>x</select></form></article>
<section id="comments"><p>A reader says many words about the article that do not belong to it at all.</p></section></div>
<footer>&copy; 2020</footer>"""


def test_regions_entities_and_broken_markup():
    main_text = html_extract.main_text
    assert main_text(PAGE) == "A title & more\nFirst para\u00adgraph with a link and a break.\nSecond <b> one"
    assert main_text(None) == main_text("") == main_text("<p") == main_text("<!-- x") == main_text("<script>x") == ""
    assert main_text("<div><p>" + "plain words " * 30 + "</div>") == ("plain words " * 30).strip()
    assert main_text("<p>" * 20_000 + "deep " * 30) != ""
    assert html_extract.parse('<a href="x>y">t</a>')[0][0].linked == 1
    assert main_text("<p>" + "a < b and 3<4 " * 20) == ("a < b and 3<4 " * 20).strip()
    assert main_text("<p class=\"never closed>" + "words in a row " * 20).count("words") == 20


BODY = "<h1>A heading of words</h1><p>" + "plain words of an article " * 20 + "</p><p>" + "and some more of them here " * 15 + "</p>"


@pytest.mark.parametrize("open_,close", [
    ('<div class="layout sidebar-right"><article>', "</article></div>"), ('<article class="post tags-news">', "</article>"), ('<article class="post social-science">', "</article>"),
    ('<div class="share">', "</div>"), ('<div class="share"><article>', "</article></div>"), ("<form><article>", "</article></form>"), ('<body class="no-sidebar search">', "</body>"), ("<nav><a href=1>x</a></nav><article>", "</article>"),
])
def test_names_of_wrappers_do_not_cost_the_article(open_, close):
    assert html_extract.main_text(open_ + BODY + close) == html_extract.main_text(BODY)
    around = '<div class="ad">' + "buy this thing now " * 5 + '</div><div class="sidebar">' + "other stories to read " * 8 + "</div><footer>all rights</footer>"
    assert html_extract.main_text("<nav><a href=1>x y</a></nav>" + open_ + BODY + close + around) == html_extract.main_text(BODY)


def test_tree_fits_its_table():
    right = total = 0
    for page in labelled_pages():
        x, y = html_extract.label_rows(page)
        right += int((html_extract.classify(html_extract.default_tree(), x) == (y > 0)).sum())
        total += len(y)
    assert right >= 0.99 * total

    def used(node):
        return {html_extract.FEATURES[node.feature]} | used(node.low) | used(node.high) if node.feature >= 0 else set()

    assert {"words", "link_density", "next_words", "next_density"} <= used(html_extract.default_tree())


def test_held_out_layouts():
    """A tree that has not seen a layout still labels nearly all its blocks."""
    pages = labelled_pages()
    right = total = 0
    for fold in range(5):
        kept = [p for i, p in enumerate(pages) if i // 4 % 5 != fold]
        tree = html_extract.fit(kept)
        for i, p in enumerate(pages):
            if i // 4 % 5 == fold:
                x, y = html_extract.label_rows(p)
                right += int((html_extract.classify(tree, x) == (y > 0)).sum())
                total += len(y)
    assert right >= 0.85 * total


@pytest.mark.parametrize("page", ["<a " * 40_000, '<a "' * 40_000, "<div>" * 10_000 + "</span>" * 10_000 + "</p>" * 10_000, "<svg>" * 40_000, "<!--" * 40_000, "<ul><li>" * 20_000, "<a b='" + "x" * 200_000, "&lt" * 60_000])
def test_broken_pages_take_linear_time(page):
    began = time.perf_counter()
    html_extract.main_text(page)
    assert time.perf_counter() - began < 2


def test_odd_rows(spark):
    rows = [(1, "u", None, "x"), (1, "u", None, "x"), (None, None, "", "y"), (3, "v", "<p>" + "some words here " * 20, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string").withColumn("n_chars", __import__("pyspark.sql.functions", fromlist=["lit"]).lit(7))
    got = sorted((r["page_id"] or 0, r["text"], r["n_chars"]) for r in html_extract.extract(pages).collect())
    assert got == [(0, "", 0), (1, "", 0), (1, "", 0), (3, ("some words here " * 20).strip(), 319)]
    assert html_extract.extract(pages.limit(0)).count() == 0
