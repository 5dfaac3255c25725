"""Articles inside wrappers whose names sound like boilerplate, odd pages, and the cut by brute force."""

from __future__ import annotations

import itertools
import random
import time

import pytest

from cohesion.llm import html_text

TITLE = "A title of the article"
FIRST = "The first paragraph of the article has quite a number of words in it."
SECOND = "The second paragraph of the article has just as many words as that, and more."
ARTICLE = f"<h1>{TITLE}</h1><p>{FIRST}</p><p>{SECOND}</p>"
TEXT = f"{TITLE} {FIRST} {SECOND}"
SIDE = "<nav><a href=a>Home</a> <a href=b>News</a></nav><div class='sidebar'><p>Another story of the site, told in short.</p></div><div id='comments'><p>I liked this one a lot, thanks for it!</p></div><footer>All about us.</footer>"


@pytest.mark.parametrize(
    "page",
    [
        f'<body class="has-sidebar"><div class="content">{ARTICLE}</div>{SIDE}</body>', f'<body class="no-sidebar"><article>{ARTICLE}</article>{SIDE}</body>', f'<body class="search-enabled cookie-ok"><main>{ARTICLE}</main>{SIDE}</body>',
        f'<div class="form-group"><article>{ARTICLE}</article></div>{SIDE}', f'<form id="aspnetForm"><main><article>{ARTICLE}</article></main>{SIDE}</form>', f'<div id="page-header-wrap"><div class="article-body">{ARTICLE}</div></div>{SIDE}',
        f'<div class="widget-area"><section role="main">{ARTICLE}</section></div>{SIDE}', f'<article><header class="entry-header"><h1>{TITLE}</h1></header><p>{FIRST}</p><p>{SECOND}</p></article>{SIDE}',
        f'<div class="related"><article><p>Short teaser here.</p></article></div><div class="post">{ARTICLE}</div>'.replace('class="post"', 'role="article"'),
        f'<article class="post with-comments">{ARTICLE}<section class="comments"><article><p>{FIRST.replace("first", "third")} {SECOND} {SECOND}</p></article></section></article>',
    ],
)
def test_wrappers_do_not_empty_the_article(page):
    assert html_text.main_text(page) == TEXT


def test_formulas_stay_in_their_sentence():
    page = f"<article><p>Let <math><mi>x</mi><mo>=</mo><mn>3</mn><annotation>x=3</annotation></math> be given. {FIRST}</p></article>"
    assert html_text.main_text(page) == f"Let x=3 be given. {FIRST}"


def test_deep_long_and_malformed_pages_end():
    begin = time.time()
    deep = "<div>" * 20_000 + ARTICLE + "</section>" * 20_000
    assert html_text.main_text(deep) == TEXT
    inline = "<b>" * 20_000 + FIRST + "<i>x" * 5000
    assert html_text.main_text(inline).startswith(FIRST)
    long = "<article>" + f"<p>{FIRST}</p>" * 20_000 + "</article>" + "<li><a href=x>y</a></li>" * 5000
    assert html_text.main_text(long) == " ".join([FIRST] * 20_000)
    assert html_text.main_text("<" * 2000 + "<p " * 2000 + '<a "') is not None
    assert time.time() - begin < 60


def test_main_text_takes_the_cheapest_cut(monkeypatch):
    """The text of small random pages against the labelling of least cost among all labellings."""
    rng = random.Random(8)
    seen = []
    monkeypatch.setattr(html_text, "minimum_cut", lambda source, sink, edges, real=html_text.minimum_cut: seen.append((source, sink, edges)) or real(source, sink, edges))
    words = "some words that are here for no reason at all but to fill".split()
    for _ in range(60):
        parts = []
        for _ in range(rng.randrange(1, 8)):
            tag = rng.choice(["p", "li", "div", "h2", "td", "section class=ad", "aside", "div class=content"])
            body = " ".join(rng.choice(words) for _ in range(rng.randrange(1, 15)))
            parts.append(f"<{tag}>{body if rng.random() < 0.7 else f'<a href=x>{body}</a>'}</{tag.split()[0]}>")
        page = "".join(parts)
        seen.clear()
        text = html_text.main_text(page)
        (source, sink, edges), = seen
        blocks = [t for b in html_text.parse(page)[0] if (t := b.text)]

        def cost(side):
            return sum(sink[i] if s else source[i] for i, s in enumerate(side)) + sum(w for a, b, w in edges if side[a] != side[b])

        least = min(cost(side) for side in itertools.product((False, True), repeat=len(blocks)))
        best = {" ".join(t for t, s in zip(blocks, side) if s) for side in itertools.product((False, True), repeat=len(blocks)) if cost(side) < least + 1e-9}
        assert text in best
