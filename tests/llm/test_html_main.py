import html
import time

import numpy as np
import pytest

from pairbits.llm import html_main as hm

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{x}</style><script>var a="</p>";</script></head><body>
<header class="site-header"><h1>Site</h1></header><nav><ul><li><a href="/a">Home</a></li><li><a href="/b">About</a></li></ul></nav><div class="cookie-banner">We use cookies. Accept them, please.</div>
<div class="ad">Buy this   now, it is cheap.</div><article><h1>A &amp; B title</h1><p><b>First line.<br><p>Second   para\ngraph with <i>inline</i> text &lt;ok&gt; &eacute;&#x21; and some more words in it.</p><p>Third one.</article>
<aside class="sidebar"><h3>Related</h3><ul><li><a href="/x">Other story</a></li></ul></aside><form class="newsletter"><label>Mail</label><input><button>Subscribe</button></form>
<section class="comments"><div class="comment"><p>I liked this a lot, thank you for writing it.</p></div></section><footer>&copy; site &middot; All rights reserved.</footer></body></html>"""


def test_blocks():
    texts = [t for t, _, _ in hm.blocks_of(PAGE)]
    assert "Second para graph with inline text <ok> é! and some more words in it." in texts
    assert not any("p{x}" in t or "var a" in t for t in texts)
    assert hm.blocks_of("") == [] and hm.blocks_of("just text")[0][0] == "just text"
    assert [t for t, _, _ in hm.blocks_of("a<!-- x <p> --> b<p>c<script>d</p>")] == ["a b", "c"]
    assert [t for t, _, _ in hm.blocks_of("1 < 2 and 3 > 2<br/>x<div title='a>b'>y</div>")] == ["1 < 2 and 3 > 2", "x", "y"]
    path = next(p for t, p, _ in hm.blocks_of(PAGE) if t == "Home")
    assert "<nav" in path and next(l for t, _, l in hm.blocks_of(PAGE) if t == "Home") == 4


@pytest.mark.parametrize(
    "page,texts",
    [
        ("<p title=it's>Don't stop</p><p>b</p>", ["Don't stop", "b"]),
        ('<p data=5">text here</p>', ["text here"]),
        ('a<p>x</p><div class="x', ["a", "x"]),
        ('a<p title="never closed>x</p>y', ["a"]),
        ('<p title="a>b" class = main-post\n>k', ["k"]),
        ("<!--> a <p>b<!-- c", ["a", "b"]),
        ("x <3 y <p>z< / p>", ["x <3 y", "z< / p>"]),
        ("a</ p>b<!doctype x>c<?xml y?>d", ["abcd"]),
        ("<title>a <b> c</title><p>d", ["a <b> c", "d"]),
        ("<template>q<template>r</template>s</template>t<svg/>u<svg>v</svg>w", ["tuw"]),
        ("<script>if (a<b) '</p>'</script >x<STYLE>p{}</style>y", ["xy"]),
        ("<p/>a<a href=x/>b</a>", ["ab"]),
    ],
)
def test_stray_markup(page, texts):
    assert hm.scan_page(page).texts == texts


def test_time_is_linear():
    for page in ('<a "' * 250_000, "<b></i>" * 150_000, "<div>" * 200_000 + "x", "<p><table>" + "<b>" * 150_000 + "<h1></h1>" * 60_000, "<" * 1_000_000, "<p title='" * 100_000):
        began = time.perf_counter()
        hm.scan_page(page)
        assert time.perf_counter() - began < 20


def test_batches_are_bounded():
    """A long page beside short ones: labelled as by itself, and not padded together with them."""
    short, model = hm.scan_page(PAGE), hm.train()
    long_ = hm.scan_page("<article>" + "<p>Some words of the text.</p>" * 3000 + "</article>")
    alone = [model.label([p])[0] for p in (short, long_)]
    seen = []
    padded, hm._padded = hm._padded, lambda xs: seen.append(max(map(len, xs)) * len(xs)) or padded(xs)
    try:
        together = model.label([short] * 60 + [long_], cells=4000)
    finally:
        hm._padded = padded
    assert max(seen) <= 4000 and (together[-1] == alone[1]).all() and all((x == alone[0]).all() for x in together[:-1])


def test_page():
    assert hm.train().extract([PAGE, ""]) == ["A & B title\nFirst line.\nSecond para graph with inline text <ok> é! and some more words in it.\nThird one.", ""]


def test_held_out_pages():
    pages, labels = hm.training_set(150, 777)
    right = np.concatenate([a == b for a, b in zip(hm.train().label(pages), labels)])
    assert right.mean() > 0.985


def test_gradients():
    """Back-propagation against finite differences."""
    rng = np.random.default_rng(0)
    m = hm.Labeller(3, 1)
    m.w = {k: v.astype(np.float64) for k, v in m.w.items()}
    d = hm.PATH_DIM + hm.WORD_DIM + hm.SHAPE_DIM
    x = rng.normal(size=(4, 2, d))
    live = np.array([[1, 1], [1, 1], [1, 0], [1, 0]], bool)
    y = rng.integers(0, 2, (4, 2)).astype(float)

    def loss():
        z, _ = m.logits(x, live)
        return np.where(live, np.log1p(np.exp(-np.abs(z))) + np.maximum(z, 0) - z * y, 0).sum() / live.sum()

    grads = m.gradients(x, live, y)
    for k in m.w:
        at = tuple(rng.integers(0, s) for s in m.w[k].shape)
        old = m.w[k][at]
        m.w[k][at] = old + 1e-3
        up = loss()
        m.w[k][at] = old - 1e-3
        down = loss()
        m.w[k][at] = old
        assert abs((up - down) / 2e-3 - grads[k][at]) < 2e-3, k


def test_frame(spark, sf):
    rows = [(1, None, "u", 5), (2, "", "u", 5), (3, PAGE, None, 5), (3, PAGE, None, 5)]
    df = spark.createDataFrame(rows, "page_id long, html string, url string, text int")
    out = hm.extract(df)
    assert out.columns == ["page_id", "url", "text"]
    assert sorted(r["text"] != "" for r in out.collect()) == [False, False, True, True]
    assert hm.extract(df.limit(0)).count() == 0
    # the given pages keep their main text in one element
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in hm.extract(pages).collect()}
    for r in pages.collect():
        body = r["html"].split("<article>")[1].split("</article>")[0]
        for t in ("p", "h1", "br"):
            body = body.replace(f"</{t}>", "\n").replace(f"<{t}>", "\n")
        lines = [" ".join(html.unescape(x.replace("<b>", "").replace("</b>", "")).split()) for x in body.split("\n")]
        assert got[r["page_id"]] == "\n".join(x for x in lines if x)
