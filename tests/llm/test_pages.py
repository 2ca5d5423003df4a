import random
import time
from itertools import product

import pytest

from driftcontrast.llm import pages
from driftcontrast.llm.mincut import Cut


def test_cut_against_all_labellings():
    rng = random.Random(6)
    for _ in range(60):
        n = rng.randint(1, 7)
        own = [(rng.randint(0, 9), rng.randint(0, 9)) for _ in range(n)]
        edges = [(a, b, rng.randint(0, 6)) for a in range(n) for b in range(a + 1, n) if rng.random() < 0.5]
        cut = Cut(n)
        for k, (s, t) in enumerate(own):
            cut.terminals(k, s, t)
        for a, b, w in edges:
            cut.arc(a, b, w, w)

        def cost(side):
            return sum(t if x else s for x, (s, t) in zip(side, own, strict=True)) + sum(w for a, b, w in edges if side[a] != side[b])

        assert cost(cut.source_side()) == min(cost(s) for s in product((False, True), repeat=n))


PAGE = """<!DOCTYPE html><html><head><title>Site &amp; title</title><style>p{}</style><script>var t="</p>";</script></head><body>
<header><a href="/">Home</a></header><nav><ul><li><a href="/a">A</a></li><li><a href="/b">B</a></li></ul></nav>
<div class="cookie-notice">We use cookies. Accept them.</div>
<article><h1>A  title&nbsp;here</h1><p>First <b>para</b>graph of the text, long enough to count. It goes on.<p>Second: caf&eacute; &#8364;5,
over two lines.<br>And on.</p><div class="ad">Buy this now. It is cheap, good and long enough.</div><p>Ok.</p>
<section class="comments"><p>Great article! I agree with every word of it, really.</p></section></article>
<aside>Related: other things that one may read.</aside><form><label>Mail</label><input></form><footer>&copy; 2024 all rights.</footer></body></html>"""


def test_article_alone_stays():
    assert pages.main_text(PAGE) == "A title here\nFirst paragraph of the text, long enough to count. It goes on.\nSecond: café €5, over two lines. And on.\nOk."


@pytest.mark.parametrize("html", [None, "", " ", "<p>", "<<<>>", "</p></div>", "<!-- open", "<script>never closed", "&amp", "<a href='x>y"])
def test_broken_pages_do_not_fail(html):
    assert isinstance(pages.main_text(html), str)


def test_truncated_entities_and_pages():
    text = "<article><p>Some long text that is the article of the page, and so on. Then &am"
    assert pages.main_text(text).endswith("Then &am")


def test_table(spark):
    rows = spark.createDataFrame([(1, "u", PAGE, "t"), (2, "u", None, "t"), (2, "u", None, "t")], "page_id long, url string, html string, text string")
    got = sorted((r.page_id, r.n_chars) for r in pages.with_main_text(rows).collect())
    assert got == [(1, len(pages.main_text(PAGE))), (2, 0), (2, 0)]


LONG = "This is the text of the article, which is long enough to be taken. It has two sentences."


@pytest.mark.parametrize(
    "html",
    [
        f"<html><head><title>t</title><meta charset=x><body><article><p>{LONG}</p></article>",
        f"<html><head><title>t</title><p>{LONG}</p>",
        f"<html><body class='sidebar-left has-header'><p>{LONG}</p></body>",
        f"<article class='post comments-open'><p>{LONG}</p></article>",
        f"<main class='with-sidebar'><div class='content no-sidebar'><p>{LONG}</p></div></main>",
        f"<article><p title='a > b'>{LONG}</p><script>if (a < b) '</p>'</script><noscript>turn it on</noscript></article>",
        f"<article><p>{LONG}</p><template><p>{LONG}</template></article>",
    ],
)
def test_the_text_is_found(html):
    assert pages.main_text(html) == LONG


def test_formulas_and_drawings_stay_and_controls_go():
    html = f"<article><p>{LONG} Here <math><mi>x</mi></math> and <svg><title>no</title><text>label</text></svg> are.</p><select><option>one</select></article>"
    assert pages.main_text(html) == f"{LONG} Here x and label are."
    assert pages.main_text(f"<article class='comment'><p>{LONG}</p></article>") == ""


@pytest.mark.parametrize(
    "html",
    ["<!" * 200_000, "</" * 200_000, "<a " * 200_000, "<a b=\"" * 100_000, "<a b='>" * 100_000, "<span>w</b>" * 60_000, "<b><div>" + "<span>w" * 50_000 + "</b>" * 50_000,
     "<span>" * 50_000 + "<p>x</p>" * 50_000, "<noscript>x" * 60_000, "<script" * 100_000, "<li>x" * 60_000, "<p>Some text here. </p><nav>link</nav>" * 10_000],
)
def test_long_broken_pages_take_linear_time(html):
    start = time.process_time()
    pages.main_text(html)
    assert time.process_time() - start < 6


def test_empty_table(spark):
    none = spark.createDataFrame([], "page_id long, url string, html string")
    assert pages.with_main_text(none).count() == 0
