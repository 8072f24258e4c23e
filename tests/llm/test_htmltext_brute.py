"""Whole pages against another tokeniser and a search over all regions; pages that would make a backtracking scanner slow."""

import html
import re
import time
from html.parser import HTMLParser

import pytest

from obscura.llm import htmltext

SF = "/root/testdata/sf0.01"


class Tags(HTMLParser):
    """Tags and text by the library's parser; elements of code are skipped."""

    def __init__(self):
        super().__init__(convert_charrefs=False)
        self.out, self.skip = [], ""

    def put(self, kind, value, extra=()):
        if not self.skip:
            self.out.append((kind, value, dict(extra)))

    def handle_starttag(self, tag, attrs):
        self.put("open", tag, attrs)
        if tag in htmltext.RAW and not self.skip:
            self.out.pop()
            self.skip = tag

    def handle_startendtag(self, tag, attrs):
        if tag not in htmltext.RAW:
            self.put("own", tag, attrs)

    def handle_endtag(self, tag):
        if self.skip == tag:
            self.skip = ""
        else:
            self.put("close", tag)

    def handle_data(self, data):
        self.put("text", data)

    def handle_entityref(self, name):
        self.put("text", f"&{name};")

    def handle_charref(self, name):
        self.put("text", f"&#{name};")


def brute(page, weights):
    """The region of greatest sum over all regions, without drops by attribute."""
    parser = Tags()
    parser.feed(page)
    parser.close()
    gone, items = [], []
    for kind, value, _ in parser.out:
        if kind == "text":
            if items and not items[-1][0] and items[-1][2] == bool(gone):
                items[-1][1] += value
            else:
                items.append(["", value, bool(gone)])
            continue
        inside = any(i[0] and i[1] in ("article", "main") for i in items) and not any(i[1] in ("/article", "/main") for i in items if i[0])
        drop = value in htmltext.DROPPED or value == "header" and not inside
        if kind == "open" and (gone or drop):
            items.append([value, value, bool(gone) or True])
            if not gone or value == gone[0]:
                gone.append(value)
            continue
        items.append([value, ("/" if kind == "close" else "") + value, bool(gone)])
        if kind == "close" and gone and value == gone[0]:
            gone.pop()
    value = [weights.get(n, htmltext.DEFAULT) if k else (-1 if out else 1) * len(n.split()) for k, n, out in items]
    before = [0.0]
    for v in value:
        before.append(before[-1] + v)
    top, a, b = 0.0, 0, 0
    for stop in range(len(value) + 1):
        for start in range(stop):
            if before[stop] - before[start] > top + 1e-9:
                top, a, b = before[stop] - before[start], start, stop
    blocks, run = [], ""
    for k, n, out in [*items[a:b], ["p", "p", False]]:
        if k in htmltext.BLOCKS:
            blocks.append(" ".join(html.unescape(run).split()))
            run = ""
        elif k == "br":
            run += " "
        elif not k and not out:
            run += n
    return "\n".join(x for x in blocks if x)


def test_whole_extraction_equals_all_regions(spark):
    pages = [r["html"] or "" for r in spark.read.parquet(f"{SF}/pages.parquet").select("html").collect()]
    weights = htmltext.fit([p for p in pages if htmltext.labelled(htmltext.tokens(p))])
    plain = [re.sub(r"""\s(class|id|role|aria-label)=("[^"]*"|'[^']*')""", "", p) for p in pages]
    assert len(plain) > 200
    for p in plain:
        assert htmltext.extract(p, weights) == brute(p, weights)


def test_text_of_the_article_stays():
    article = lambda x: f"<article><p>first words of it</p>{x}<p>last words of it</p></article>"
    for x in ('<div class="related-work"><p>kept text</p></div>', '<section class="share-price"><p>kept text</p></section>', '<p id="search-method">kept text</p>', "<svg/><p>kept text</p>", "<svg><p>kept text</p>", "<button><p>kept text</p>"):
        assert htmltext.extract(article(x), {}) == "first words of it\nkept text\nlast words of it", x


@pytest.mark.parametrize("unit", ['<p x="', "<svg ", "<svg>", "<a '\"", "<!", "</p ", "<script>", '<i class="advert_advert_advert_x">', "&", "<div>a"])
def test_time_is_linear(unit):
    began = time.perf_counter()
    htmltext.extract(unit * (2_000_000 // len(unit)), {})
    assert time.perf_counter() - began < 5
