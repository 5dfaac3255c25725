"""Pages with missing end tags."""

from __future__ import annotations

import pytest

from cohesion.llm import html_text

FIRST = "The first paragraph of the article has quite a number of words in it."
SECOND = "The second paragraph of the article has just as many words as that."


@pytest.mark.parametrize("tag", ["button", "select", "object", "canvas", "svg", "math", "audio", "video", "noscript", "template"])
def test_an_unclosed_element_does_not_take_the_article(tag):
    before = f"<body><{tag}>Menu<article><p>{FIRST}</p><p>{SECOND}</p></article></body>"
    inside = f"<body><article><p>{FIRST}</p><{tag}>Menu<p>{SECOND}</p></article></body>"
    for page in (before, inside):
        text = html_text.main_text(page)
        assert FIRST in text and SECOND in text and "Menu" not in text


def test_a_later_button_does_not_close_an_unclosed_one():
    text = html_text.main_text(f"<body><button>Menu<article><p>{FIRST}</p><p>{SECOND}</p></article><button>Top</button></body>")
    assert FIRST in text and SECOND in text and "Menu" not in text and "Top" not in text


def test_raw_text_without_an_end_takes_the_rest():
    assert html_text.main_text(f"<body><article><p>{FIRST}</p><script>x<p>{SECOND}</p></article>") == FIRST
