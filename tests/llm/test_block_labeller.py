import html as entities
import re

import numpy as np
import pytest

from trimatch.llm import block_labeller as m
from trimatch.llm.html_blocks import WIDTH, blocks
from trimatch.llm.html_training import Pages


def texts(html):
    return [b.text for b in blocks(html)]


def test_scanner_on_broken_html():
    assert texts("<p>a<b>b</b>c<p>d &amp; e&nbsp;f &am") == ["abc", "d & e f &am"]
    assert texts("<script>var t='</p>';</script><style>x{}</style>y<!-- z --><title>t</title>") == ["y"]
    assert texts("1 < 2 <3 and <a title=\"x>y\">link</a> <br>end<") == ["1 < 2 <3 and link end"]
    assert texts("<ul><li>one<li>two</ul>t<scr") == ["one", "two", "t"]
    assert texts("<div>a</article></div></p>b<p class='unbalanced>c</p><p>d</p>")[0] == "a"
    assert texts("<script>never closed") == texts("") == texts("<!-- open") == texts("<p") == []
    assert len(texts("<div>" * 5000 + "deep")) == 1
    assert blocks('<a href="/x">abc</a>d')[0].linked == 3


def test_scanner_has_no_caps():
    long = "x" * 2000
    assert (blocks(f'<p data-x="{long}" class="notice">a</p>')[0].path == blocks('<p class="notice">a</p>')[0].path).all()
    assert texts(f'<a title="{"a>b" * 50}">link</a>') == ["link"]
    assert texts("<p title='never closed>a</p><p>it's b</p>") == ["a", "it's b"]
    assert texts("<p>so <math><mi>x</mi><mo>=</mo><mn>2</mn></math> holds <svg><text>y</text></svg></p>") == ["so x=2 holds y"]
    nav = "<div>" * 3000 + "<span>" * 3000 + "in" + "</span>" * 3000 + "</div>" * 3000
    after = blocks(f"<nav>{nav}</nav><article><p>out</p></article>")[-1]
    assert after.text == "out" and (after.path == blocks("<article><p>out</p></article>")[0].path).all()
    assert len(texts("<b>" * 100_000 + "</i>" * 100_000 + "x")) == 1


def test_gradients_equal_differences():
    rng = np.random.default_rng(3)
    w = {k: v.astype(np.float64) for k, v in m.initial(1).items()}
    x, mask = m.padded([rng.random((5, WIDTH)), rng.random((3, WIDTH))])
    y = rng.random(mask.shape) > 0.5
    _, grads = m.gradients(w, x, mask, y)
    for k in w:
        at = tuple(rng.integers(0, s) for s in w[k].shape)
        loss = []
        for e in (1e-3, -1e-3):
            v = {n: a.copy() for n, a in w.items()}
            v[k][at] += e
            loss.append(m.gradients(v, x, mask, y)[0])
        assert grads[k][at] == pytest.approx((loss[0] - loss[1]) / 2e-3, rel=0.05, abs=2e-5), k


def test_padding_changes_nothing():
    rng = np.random.default_rng(4)
    a, b = rng.random((4, WIDTH)), rng.random((9, WIDTH))
    alone, _ = m.forward(m.initial(2), *m.padded([a]))
    both, _ = m.forward(m.initial(2), *m.padded([a, b]))
    assert np.allclose(alone[0], both[0, :4], atol=1e-5)


def test_held_out_pages_made_by_rule():
    made, right, total = Pages(12345), 0, 0
    for _ in range(200):
        found, y = m.labelled(made.page())
        if found:
            right += int((m.label(m.trained(), [found])[0] == y).sum())
            total += len(y)
    assert right / total > 0.97


def test_given_pages(spark):
    rows = {r.page_id: r for r in m.op4_html_extraction(spark, "/root/testdata/sf0.01").collect()}
    exact = 0
    for p in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect():
        inner = re.search(r"<article>(.*?)(</article>|$)", p.html, re.S)[1]
        want = " ".join(entities.unescape(re.sub(r"<[^>]*>|<[^<>]*$", " ", inner)).split())
        r = rows[p.page_id]
        assert r.n_chars == len(r.text) and r.url == p.url
        exact += r.text == want
    assert exact / len(rows) > 0.95


def test_regions_of_a_handmade_page(spark):
    page = """<html><body><header><a href=/>Site</a></header><nav><ul><li><a href=/a>Home</a><li><a href=/b>News</a></ul></nav>
    <div class="cookie-notice">We use cookies. Accept them all now please.</div><main><h1>A long title of the story here</h1>
    <p>First paragraph of the story, with several words in it.</p><p>Second paragraph of the story, with a few more words in it.</p></main>
    <aside class="sidebar"><h3>Related</h3><ul><li><a href=/c>Another story to read</a></li></ul></aside>
    <form class="newsletter"><label>Your e-mail</label><button>Send</button></form>
    <section id="comments"><h3>Comments</h3><p>I liked this story a lot, thank you.</p></section><footer>&copy; 2020 All rights reserved</footer></body></html>"""
    want = "A long title of the story here First paragraph of the story, with several words in it. Second paragraph of the story, with a few more words in it."
    rows = [(1, "u", page, "x"), (2, None, None, "x"), (2, "u", "", "x"), (3, "u", "<article>" + "<p>word and word again.</p>" * 20_000 + "</article>", "x")]
    got = m.extract(spark.createDataFrame(rows, "page_id long, url string, html string, text string")).collect()
    assert sorted((r.page_id, r.text) for r in got)[:3] == [(1, want), (2, ""), (2, "")]
    assert [r.n_chars for r in got if r.page_id == 3][0] > 400_000
    assert m.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
