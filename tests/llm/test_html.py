"""Main text: an independent reading of the given pages, what the ratios decide, pages without helpful elements, cost."""

import html
import re
import time

import numpy as np
import pyarrow.parquet as pq
import pytest

from relaxq.llm import html_extract

LONG = "word and other words of a long paragraph that goes on for a while, until it ends. " * 3
PARA = LONG.strip()


def plain_article(page):
    """The given pages have one article of h1, p, b and br; adverts stand before it."""
    inner = re.search(r"<article>(.*)</article>", page, re.S)[1]
    blocks = re.split(r"</?(?:h1|p)[^>]*>", inner)
    texts = [" ".join(html.unescape(re.sub(r"</?b>", "", re.sub(r"<br>", " ", b))).split()) for b in blocks]
    return "\n\n".join(t for t in texts if t)


@pytest.fixture(scope="module")
def pages(data):
    return [p or "" for p in pq.read_table(f"{data}/pages.parquet")["html"].to_pylist()]


def test_given_pages_equal_a_plain_reading(pages):
    for p in pages:
        assert html_extract.main_text(p) == plain_article(p)


def test_ratios_decide(pages, monkeypatch):
    right = [html_extract.main_text(p) for p in pages]
    rng = np.random.default_rng(0)
    for other in (lambda r: np.ones(len(r), bool), lambda r: rng.random(len(r)) < 0.5):
        monkeypatch.setattr(html_extract, "content_lines", other)
        changed = sum(html_extract.main_text(p) != t for p, t in zip(pages, right, strict=True))
        assert changed > len(pages) / 2


CASES = {
    "state names": (f'<div class="content has-sidebar"><h1>T</h1><p>{LONG}</p><p>Tiny.</p></div>', ["T", PARA, "Tiny."]),
    "named wrapper": (
        f'<body><nav><a href=1>x</a></nav><div id="post-related-study"><h1>T</h1><p>{LONG}</p></div><div class="sidebar"><p>Aside {LONG}</p></div><div class=comments><p>I say {LONG}</p></div></body>',
        ["T", PARA],
    ),
    "nothing named": (
        f"<body><div>Site name</div><ul><li><a href=1>x</a><li><a href=2>y</a></ul><div><h1>Title</h1><div class=lead>Lead text</div><div><p>{LONG}</p>"
        "<p><a href=x>a link that is the whole block</a></p><p>End.</p></div></div><div>Copyright 2020 us</div></body>",
        ["Title", "Lead text", PARA, "a link that is the whole block", "End."],
    ),
    "no container": (f"<body><div>Site</div><h1>T</h1><p>{LONG}</p><p>end</p><footer><p>All rights {LONG}</p></footer></body>", ["T", PARA, "end"]),
    "cards": (f"<main><h1>T</h1><article><p>{LONG * 3}</p><p>x</p></article><article class=card><h3>o</h3><p>{LONG}</p></article></main>", ["T", (LONG * 3).strip(), "x"]),
    "comments longer than the article": (f'<div id=a><h1>T</h1><p>{LONG}</p></div><div id="user-comments"><p>{LONG * 9}</p><p>{LONG * 9}</p></div>', ["T", PARA]),
    "hidden": (f'<article><p>{LONG}</p><p style="display: none">no</p><div hidden>no</div><p>yes</p></article>', [PARA, "yes"]),
}


@pytest.mark.parametrize("name", CASES)
def test_pages_without_helpful_elements(name):
    page, want = CASES[name]
    assert html_extract.main_text(page).split("\n\n") == want


def test_deep_nesting_costs_its_depth():
    began = time.perf_counter()
    n = 20_000
    for page in ("<div>" * n + "text" + "</div>" * n, "<p>" + "<b>" * n + "<p>x</p>" * n, "<div>a" * n, "<ul><li>" * n + "x"):
        assert html_extract.main_text(page)
    assert time.perf_counter() - began < 30


def test_edges(spark):
    df = spark.createDataFrame([(1, None, "u", "c"), (2, "", None, "c"), (None, "<p>x</p>", "u", "c"), (1, None, "u", "c")], "page_id long, html string, url string, n_chars string")
    got = html_extract.extract_with(df, "url").collect()
    assert sorted((r["page_id"] or 0, r["text"]) for r in got) == [(0, "x"), (1, ""), (1, ""), (2, "")]
    assert html_extract.extract_with(df.limit(0), "url").count() == 0
