"""Heads without an end tag and self-closed svg elements hide nothing of the page."""

import pytest

from winglattice.llm.warc_derivatives import plain_text


@pytest.mark.parametrize(
    "page, text",
    [
        ("<html><head><title>T <p> U</title><meta charset=x><body><p>shown</p>", "shown"),
        ("<head><title>T</title>\n<script>'<div>'</script><link href=x><div>shown</div>", "shown"),
        ("<head><title>T</title>shown", "shown"),
        ("<HEAD lang=x><style>p{}</style></HEAD><p>shown", "shown"),
        ("<header>shown</header> too", "shown\ntoo"),
        ("a <svg width=1 /> shown <svg><text>no</text></svg> b", "a shown b"),
        ("a <svg/> shown", "a shown"),
        ("<head><title>cut", ""),
    ],
)
def test_visible_text(page, text):
    assert plain_text(page) == text
