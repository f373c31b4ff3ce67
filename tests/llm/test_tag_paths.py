import html
import re
import time
from html.parser import HTMLParser

import pytest

from skewindex.llm import tag_paths as tp


def article_of(page):
    """The given pages' article, by their own template."""
    inner = re.search(r"<article>(.*)</article>", page, re.S)[1]
    return " ".join(html.unescape(re.sub(r"</?(?:p|h1|br)>", " ", inner).replace("<b>", "").replace("</b>", "")).split())


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_given_pages(spark, sf):
    pages = spark.read.parquet(f"/root/testdata/{sf}/pages.parquet")
    truth = {r.page_id: article_of(r.html) for r in pages.collect()}
    rows = tp.extract(pages).collect()
    assert {r.page_id: r.text for r in rows} == truth
    assert all(r.n_chars == len(r.text) for r in rows)


PAGE = """<html><head><title>No</title><style>p{}</style></head><body><header><h1>Site</h1></header>
<nav><ul><li><a href=x>Home</a><li><a href=y>News</a></ul></nav><div class="cookie-notice">We use cookies, sorry.</div>
<div id="content"><h2>Title &amp; more</h2><p>First paragraph, with <b>bold</b>ness and an <a href=z>inline link</a>. It goes on, and on.
<p>Second&nbsp;one: short.</p><table><tr><td>cell one<td>cell two</table><form><input name=q> Search here</form>
<script>var a = "<p>not text</p>";</script><!-- neither <p> this --><p>Third paragraph, last of all; it is long enough, too.</p>
<div class=comments><p>Reader: this is a comment, quite long and with punctuation, indeed.</p></div></div>
<aside><p>Read also, on the side.</p></aside><footer>&copy; All rights.</footer></body></html>"""


def test_other_template():
    assert tp.main_text(PAGE) == (
        "Title & more First paragraph, with boldness and an inline link. It goes on, and on. Second one: short. "
        "cell one cell two Third paragraph, last of all; it is long enough, too."
    )


def test_edges(spark):
    long = "<p>" + "word, " * 200_000 + "</p>"
    rows = [(1, None), (2, ""), (3, "  "), (4, "plain &lt;text&gt; only"), (5, "<p>un<b>closed"), (None, "</div><p>stray</p>"), (6, "<<<>>> a < b"), (6, "<p title='a>b'>q</p>")]
    pages = spark.createDataFrame([(a, None, b, "clash") for a, b in [*rows, (7, long), (8, "<script>x</script>")]], "page_id long, url string, html string, text string")
    got = [(r.page_id, r.text) for r in tp.extract(pages).collect()]
    assert len(got) == 10
    for want in [(1, ""), (2, ""), (3, ""), (4, "plain <text> only"), (5, "unclosed"), (None, "stray"), (6, "q"), (7, ("word, " * 200_000).strip()), (8, "")]:
        assert want in got
    assert tp.extract(pages.limit(0)).collect() == []


LONG = "A sentence of the article, which goes on, and on; it has marks, too."


@pytest.mark.parametrize("inner", ["<section>{}</section>", "<ul><li>{}</li></ul>", "<blockquote><p>{}</p></blockquote>", "<table><tr><td>{}</td></tr></table>"])
def test_the_whole_article_around_a_large_part(inner):
    large = " ".join([LONG] * 8)
    page = f"<body><nav>Menu</nav><article><h1>Title</h1><p>{LONG}</p>{inner.format(large)}<p>{LONG}</p></article><footer>End</footer></body>"
    assert tp.main_text(page) == f"Title {LONG} {large} {LONG}"


def test_headline_beside_the_body():
    page = f"<article><h1>T</h1><div class=body><p>{LONG}</p><p>{LONG}</p></div></article>"
    assert tp.main_text(page) == f"T {LONG} {LONG}"


@pytest.mark.parametrize("name", ["content no-sidebar", "post comment-open", "promo-layout"])
def test_names_that_do_not_mark_a_page(name):
    page = f"<body><div class='{name}'><h1>T</h1><p>{LONG}</p><p>{LONG}</p></div><div class='sidebar-box'><p>Aside, here.</p></div></body>"
    assert tp.main_text(page) == f"T {LONG} {LONG}"


ASIDE = (
    '<nav><ul><li><a href="/a">Home</a></li><li><a href="/b">News, and more</a></li></ul></nav><div class="cookie-notice">We use cookies, sorry.</div>'
)
AFTER = '<div id="comments"><p>Reader: a comment, with marks, and quite long; really.</p></div><aside>Also read, this.</aside><footer>&copy; All rights.</footer>'


class Plain(HTMLParser):
    """The words of the article's markup, by another parser."""

    def __init__(self, markup):
        super().__init__()
        self.words = []
        self.feed(markup)

    def handle_data(self, data):
        self.words += data.split()


@pytest.mark.parametrize(
    "frame",
    [
        "<div class='hfeed site no-sidebar'>{}</div>", "<div class='layout has-sidebar'>{}</div>", "<div class='elementor-widget-container'>{}</div>",
        "<div class='entry-content share'>{}</div>", "<div class='comment-free search-page'>{}</div>", "<form id='aspnetForm' action='x'>{}</form>",
        "<main>{}</main>", "<div id=page><div id=main-wrapper><section>{}</section></div></div>", "<table class=layout><tr><td>{}</td></tr></table>",
        "<article class='post type-post'>{}</article>", "{}", "<div role=main><div class='td-post-content social'>{}</div></div>",
    ],
)
def test_templates(frame):
    rest = "".join(f"<p>{LONG} Number {i}, <em>as</em> it were.</p>" for i in range(6))
    article = f"<h1>Title</h1>{rest}<ul><li>{LONG}</li></ul><blockquote>{LONG}</blockquote><p>Last.</p>"
    page = f"<html><head><title>No</title></head><body>{ASIDE}{frame.format(article)}{AFTER}</body></html>"
    assert tp.main_text(page).split() == Plain(article).words


def test_a_form_beside_the_article_and_long_comments_go():
    form = f"<form><p>{LONG}</p><label>Name</label></form>"
    comments = f"<div class=comments>{'<p>' + LONG + ' Says a reader.</p>'}</div>" * 5
    assert tp.main_text(f"<div id=content><p>{LONG}</p><p>{LONG}</p>{form}</div>{comments}") == f"{LONG} {LONG}"


@pytest.mark.parametrize("page", ["<a " + "\"'" * 50_000, '<a ="> "' * 15_000, "<a =\"'" * 15_000, "<a " * 30_000 + ">", "<" * 100_000, "<a x='" + '"' * 100_000 + ">", "<!--" * 25_000])
def test_reading_is_linear(page):
    began = time.thread_time()
    tp.main_text(page)
    assert time.thread_time() - began < 3


@pytest.mark.parametrize("tag", ["<p title='a>b'>", '<p title = "a>b" x>', "<p don't>", "<p a=b'c>", "<p a='unclosed>"])
def test_quotes_in_tags(tag):
    assert tp.main_text(f"<div>{tag}{LONG}</p></div>") == LONG
