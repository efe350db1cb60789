"""Rules of the main-text extraction, each with a page on which it decides."""

import re
import time
from collections import Counter

import pytest

from graphpush.llm import extract as X

LONG = "It was the story of a man and a dog that they told to us by the sea, and it is long enough to count"
POOR = "Zorb klint wexal prum dasko vintar hulpen grosk timbel anvik sortu mellag fint korva dunsel"


def page(*parts):
    return "<html><head><title>T</title></head><body>" + "".join(parts) + "</body></html>"


@pytest.mark.parametrize(
    ("html", "text"),
    [
        (None, ""),
        ("", ""),
        ("plain text only", "plain text only"),
        (f"<article><p>{LONG}</p><article class='comment'><p>{LONG} indeed</p></article></article>", LONG),
        (f"<article><p>{LONG}</p></article><article class='comment'><p>{LONG} indeed</p></article>", LONG),
        (f"<article><p>{LONG}</p></article><div id='comments'><p>{LONG} indeed</p></div>", LONG),
        (f"<article><p>{LONG}</p><div itemprop='comment'>{LONG} indeed</div></article>", LONG),
        (f"<div class='share-price-report'><p>{LONG}</p></div>", LONG),
        (f"<article><div class='search-and-rescue'><p>{LONG}</p></div></article>", LONG),
        (f"<article><p>{LONG}</p><form><p>{LONG} indeed</p></form><aside>{LONG}</aside><p>End.</p></article>", f"{LONG} End."),
        (f"<article><header><h1>Head</h1><p>by someone</p></header><p>{LONG}</p><footer>{LONG}</footer></article>", f"Head {LONG}"),
        (f"<article><h1>Only</h1><p>short.</p></article><footer>{LONG}</footer>", "Only short."),
        (f"<article><p>{LONG}</p><ul><li><a href='/a'>Some other page</a></li><li>More</li><li><a href='/b'>Yet another page</a></li></ul><p>{LONG}</p></article>", f"{LONG} {LONG}"),
        (f"<article><p>a &amp; b&nbsp;c &lt;d&gt; &#233; &unknown; <![CDATA[x < y]]> {LONG}<!-- no --></p><p>1 < 2</p></article>", f"a & b c <d> é &unknown; x < y {LONG} 1 < 2"),
        (f"<article><p>{LONG}<script>var a='</p>';</script> on</p><p hidden>{LONG}</p><p style='display: none'>{LONG}</p></article>", f"{LONG} on"),
        (f"<article><p title='a > b'>{LONG}</p><p title=\">{LONG}</p></article>", f"{LONG} {LONG}"),
        (f"<div>{POOR}</div><article>{LONG}</article>", LONG),
    ],
)
def test_pages(html, text):
    assert X.main_text(html) == text


def test_each_pass_and_measure_decides(monkeypatch):
    """Plain divs: only density, links, length and the neighbours can tell."""
    plain = page(
        "<div><a href='/'>Home</a></div><div><a href='/n'>News of the day</a></div><div>Short note</div>",
        f"<div>Head of it</div><div>{LONG}</div><div>Short.</div><div>{POOR}</div><div>{LONG}</div>",
        "<div><a href='/x'>One of the others that you can read on this site and that is a link from here to there</a></div><div>Imprint</div>",
    )
    want = f"Head of it {LONG} Short. {POOR} {LONG}"
    assert X.main_text(plain) == want
    found = X.blocks(plain)
    first = X.decided(found)
    assert None in first and True in first and False in first
    with_second = X.labels(found)
    assert [bool(x) for x in first] != with_second  # pass two adds the short ones
    with monkeypatch.context() as m:
        m.setattr(X, "STOP_WORDS", set())
        assert X.main_text(plain) != want
    assert X.labels(found, long=500) != with_second
    assert X.labels(found, links=2.0) != with_second


def strip(html):
    """The page without landmark elements and classes."""
    return re.sub(r" (class|id|role)=\"[^\"]*\"", "", re.sub(r"<(/?)(article|nav|footer|main|header|aside)\b", r"<\1div", html))


def test_pages_without_landmarks(spark):
    rows = [r.html for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("html").collect()]
    both = kept = all_ = 0
    for h in rows:
        want, got = Counter(X.main_text(h).split()), Counter(X.main_text(strip(h)).split())
        both, kept, all_ = both + sum((want & got).values()), kept + sum(got.values()), all_ + sum(want.values())
    assert 2 * both / (kept + all_) > 0.98


def test_given_pages_against_their_articles(spark):
    """Brute force on pages of one shape: the article's blocks, split at block tags."""
    import html

    for h in [r.html for r in spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("html").collect()]:
        body = re.search(r"<article>(.*)</article>", h, re.S)[1]
        parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", x)).split()) for x in re.split(r"</?(?:p|h1|br|li|ul|div)\b[^>]*>", body)]
        assert X.main_text(h) == " ".join(x for x in parts if x)


@pytest.mark.parametrize("bad", ["<a b", "<a b='", '<a b="x>', "<button>", "<script>", "<!--", "<", '<a "', "<div>", "</p>", "<div></p>"])
def test_hostile_pages_take_linear_time(bad):
    began = time.time()
    X.main_text(bad * (1_000_000 // len(bad)))
    assert time.time() - began < 8


def test_extract_keeps_every_row(spark):
    pages = spark.createDataFrame([(1, "u", None, 0), (1, "u", None, 0), (2, None, "<p>x</p>", 0), (None, "v", "", 0)], "page_id long, url string, html string, text long")
    got = sorted((r.page_id or 0, r.url or "", r.text, r.n_chars) for r in X.extract(pages).collect())
    assert got == [(0, "v", "", 0), (1, "u", "", 0), (1, "u", "", 0), (2, "", "x", 1)]
    assert X.extract(pages.limit(0)).count() == 0
