from obscura.llm import htmltext

PAGE = (
    '<!DOCTYPE html><html><head><title>T t</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/a">menu one</a></li></ul></nav>'
    '<!-- ad --><div class="ad">buy this now please</div><article><h1>Head &amp; tail&amp</h1><p>One <b>two</b>\n three.<br><p>Four &lt; 5<aside>side words here</aside></article>'
    '<div id="comments"><p>first comment of a reader</p></div><form><label>name</label></form><footer>&copy; all rights</footer></body></html>'
)
WANT = "Head & tail&\nOne two three.\nFour < 5"


def test_article_without_its_surroundings():
    assert htmltext.extract(PAGE, {}) == WANT
    weights = htmltext.fit([PAGE] * 3)
    assert htmltext.extract(PAGE, weights) == WANT
    assert all(w < 0 for w in weights.values())


def test_weights_keep_unmarked_text_out():
    page = "<body><div>" + "noise " * 30 + "</div><table></table><article><p>real text of the page here</p></article></body>"
    assert htmltext.extract(page, {}).startswith("noise")
    assert htmltext.extract(page, htmltext.fit([page])) != htmltext.extract(page, {})


def test_scan_equals_all_regions():
    found = htmltext.tokens("<div>a b<p>c</p><hr>d e f<td>g</td></div><i>h</i>")
    counts = htmltext.words(found)
    w = {"hr": -2.5, "td": -1.0, "p": -0.5}
    value = [w.get(n, htmltext.DEFAULT) if k else c for (k, n, _), c in zip(found, counts, strict=True)]
    top = max(sum(value[a:b]) for a in range(len(value)) for b in range(a, len(value) + 1))
    a, b, score = htmltext.best(found, w, counts)
    assert score == top == sum(value[a:b])


def test_odd_pages(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", "<<<"), (4, "u", "plain text"), (5, "u", PAGE), (5, "u", PAGE), (None, "u", "<p>a &nbsp; b</p>" * 3)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as text", "2 as n_chars")
    got = [(x["page_id"], x["text"], x["n_chars"]) for x in htmltext.main_text(df).collect()]
    texts = ["", "", "<<<", "plain text", WANT, WANT, "a b\na b\na b"]
    assert got == [(r[0], t, len(t)) for r, t in zip(rows, texts, strict=True)]
    assert htmltext.main_text(df.limit(0)).count() == 0
