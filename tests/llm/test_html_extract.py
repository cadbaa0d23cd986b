import html
import re

import numpy as np
import pytest

from nnvote.llm import html_extract as H
from nnvote.sources.tables import table

MODEL = H.default_model()


def text(source):
    return H.extract([source], MODEL)[0]


def test_messages_equal_enumeration():
    page = H.parse("<body><nav><a>x</a></nav><div><p>One two three.</p><p>y</p></div></body>")
    f = H.forest([page], MODEL.index)
    unary = H._unary(f, MODEL.weights)
    n = f.n
    total, on = 0.0, np.zeros(n)
    for bits in range(1 << n):
        y = [(bits >> i) & 1 for i in range(n)]
        score = sum(unary[i, y[i]] for i in range(n)) + sum(MODEL.edges[f.kinds[i], y[f.parents[i]], y[i]] for i in range(n) if f.parents[i] >= 0)
        total += np.exp(score)
        on += np.exp(score) * np.array(y)
    assert H.marginals(f, MODEL) == pytest.approx(on / total, abs=1e-9)


def test_held_out_layouts():
    wrong = blocks = 0
    for source, kept in H.labelled_pages(300, 4242):
        want = [" ".join(x.split()) for x in kept]
        got = text(source).split("\n")
        blocks += len(want)
        wrong += len(set(want) ^ set(got) - {""})
    assert wrong / blocks < 0.01


def article(page):
    start = page.index("<article>") + 9
    end = page.find("</article>", start)
    inner = page[start : end if end >= 0 else None]
    blocks = (" ".join(html.unescape(re.sub(r"<[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1)>", inner))
    return "\n".join(b for b in blocks if b)


def test_given_pages(spark):
    pages = table(spark, "/root/testdata/sf0.01", "pages")
    want = {r.page_id: article(r.html) for r in pages.collect()}
    got = H.main_text(pages).collect()
    assert {r.page_id: r.text for r in got} == want
    assert all(r.n_chars == len(r.text) for r in got)


def test_parser():
    blocks = lambda s: [b for _, b in H.parse(s).blocks]
    assert blocks("<p>a<p>b<div>c</div>d") == ["a", "b", "c", "d"]
    assert blocks("<p><b>a<br>x<p>b &amp; c&nbsp;&lt;d") == ["a x", "b & c <d"]
    assert blocks("<script>if (a<b) '</p>'</script><p>x</p><style>p{}</style>") == ["x"]
    assert blocks("<ul><li>a<li>b<ul><li>c</ul><li>d</ul>") == ["a", "b", "c", "d"]
    assert blocks("<!-- <p>no</p> --><p title='a>b'>yes</p><!-- open <p>no") == ["yes"]
    assert blocks("a < b <1 <p class=x") == ["a < b <1"]
    assert blocks("<table><tr><td>1<td>2<tr><td>3</table>") == ["1", "2", "3"]
    assert blocks("</div></p>x") == ["x"]


def test_kinds_of_boilerplate_go():
    body = "<h1>A title of the story</h1><p>The first paragraph has a sentence. And more of it.</p><p>Short.</p><ul><li>One point</li><li>Another point</li></ul>"
    page = f"""<html><head><title>T</title></head><body><header class="site-header"><a href="/">Home</a></header><nav><ul><li><a href=1>One</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies. Please accept.</p><button>OK</button></div><aside class="sidebar"><h3>Related</h3><ul><li><a href=2>Other story</a></li></ul></aside>
<article>{body}<div class="ad">Buy this now. It is good.</div></article><form action="/s"><label>Mail</label><p>Subscribe to us.</p></form>
<section class="comments"><h2>Comments</h2><div class="comment"><p>I liked this story. Thanks.</p></div></section><footer>&copy; 2024 Someone</footer></body></html>"""
    assert text(page) == "A title of the story\nThe first paragraph has a sentence. And more of it.\nShort.\nOne point\nAnother point"


def test_odd_rows(spark):
    big = "<article>" + "<p>Some words of a paragraph.</p>" * 20_000 + "</article>"
    rows = [(1, None, None, "n"), (2, "u", "", "n"), (3, "u", "plain words only.", "n"), (4, "u", "<" * 5000, "n"), (5, "u", "<a href=\"" * 2000, "n"), (6, "u", big, "n"), (6, "u", big, "n"), (None, "u", "<div>" * 3000 + "x", "n")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    out = H.main_text(pages).collect()
    assert len(out) == len(rows)
    by = {r.page_id: r for r in out}
    assert by[1].text == "" and by[2].text == "" and by[1].url is None
    assert by[6].text.count("\n") == 19_999
    assert H.main_text(pages.limit(0)).count() == 0
