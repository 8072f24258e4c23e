import pytest

from obscura.llm import htmltext

ARTICLE = "<article><h1>Title here</h1><p>one two three four five</p></article>"
WANT = "Title here\none two three four five"


@pytest.mark.parametrize("wrap", ['<div class="layout has-sidebar">', '<div class="no-sidebar">', '<div class="nav-open">', '<form id="form1">', '<div class="sidebar">'])
def test_a_wrapper_does_not_drop_the_article(wrap):
    close = f"</{wrap[1:].split()[0]}>"
    page = f"<html><body>{wrap}<nav>menu menu</nav>{ARTICLE}{close}</body></html>"
    assert htmltext.extract(page, {}) == WANT


def test_a_drop_goes_on_after_the_article():
    page = f'<form id="f"><b>before</b>{ARTICLE}<b>after after after after</b></form><aside><article>teaser teaser teaser</article></aside>'
    assert htmltext.extract(page, {}) == WANT


def test_sections_and_headings_of_an_article_stay():
    page = '<article><p>one two three</p><section class="related-work"><h2 id="search">Search</h2><p id="notice">four five six</p></section><div class="social-share">seven eight</div></article>'
    assert htmltext.extract(page, {}) == "one two three\nSearch\nfour five six"
