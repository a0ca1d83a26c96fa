import numpy as np
import pytest

from hashsample.llm.html_text import Weights, encode, extract_main_text, gradient, invented_page, leaf_blocks, logits, main_texts, trained


def texts(page):
    return [b.text for b in leaf_blocks(page)]


def test_blocks():
    assert texts("<p>a <b>b</b>c&amp;&nbsp;d\n e<p>f<br>g<div>h") == ["a bc& d e", "f", "g", "h"]
    assert texts("<script>if (a<b) '</p>'</script><style>p{}</style><p>x<!-- y -->z</p>") == ["xz"]
    assert texts("1 < 2 and <3") == ["1 < 2 and <3"]
    assert texts("<noscript>n</noscript><template><p>t</p></template>ok") == ["ok"]
    assert texts('<a title="x > y" href=q>k</a>') == ["k"]
    assert texts("<script>never closed <p>x") == []
    assert texts("<div" * 5 + ">a") == ["a"]
    assert texts("") == [] and texts("<!-- open") == []
    assert len(leaf_blocks("<div>" * 5000 + "deep" + "<p>x" * 3000)) == 3001


def test_gradient():
    r = np.random.default_rng(0)
    w = Weights(3)
    for n in Weights.NAMES:
        setattr(w, n, getattr(w, n).astype(np.float64))
    data = [(encode(leaf_blocks(p)), None) for p, _ in (invented_page(r) for _ in range(3))]
    pages = [d[0] for d in data]
    y = r.integers(0, 2, sum(len(p[0]) for p in pages)).astype(float)
    _, g = gradient(w, pages, y)
    loss = lambda: gradient(w, pages, y)[0]
    for n in Weights.NAMES:
        a = getattr(w, n)
        at = np.unravel_index(np.abs(g[n]).argmax(), a.shape)
        keep, e = a[at], 1e-3
        a[at] = keep + e
        up = loss()
        a[at] = keep - e
        down = loss()
        a[at] = keep
        assert (up - down) / (2 * e) == pytest.approx(g[n][at], rel=0.05, abs=1e-5)


def test_held_out_accuracy():
    r = np.random.default_rng(123)
    right = total = 0
    for _ in range(200):
        page, labels = invented_page(r)
        found = leaf_blocks(page)
        if found and len(found) == len(labels):
            z = logits(trained(), [encode(found)]) >= 0
            right += (z == np.array(labels)).sum()
            total += len(labels)
    assert right / total > 0.98


PAGE = """<html><head><title>T</title></head><body><header><p>Site name</p></header><nav><ul><li><a href=/>Home</a></li><li><a href=/x>News</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies.</p></div><article><h1>The head&shy;line</h1><p>First  paragraph of the story, with <i>some</i> words.</p><p>Second one follows it here.</p>
<div class="ad"><p>Buy now</p></div><p>Third and last paragraph of the story.</p></article><section class="comments"><div class="comment"><p>I agree with this.</p></div></section>
<form><p>Search</p><button>Go</button></form><footer>&copy; someone</footer></body></html>"""


def test_page_and_frame(spark):
    want = "The head\xadline First paragraph of the story, with some words. Second one follows it here. Third and last paragraph of the story."
    assert main_texts([PAGE, None, ""], trained()) == [want, "", ""]
    d = spark.createDataFrame([(PAGE, 1, "u", "k"), (None, 2, None, "k"), ("", None, "v", "k"), (PAGE, 1, "u", "k")], "html string, page_id long, url string, text string")
    got = [tuple(r) for r in extract_main_text(d).collect()]
    assert got == [(1, "u", want, len(want)), (2, None, "", 0), (None, "v", "", 0), (1, "u", want, len(want))]
    assert extract_main_text(d.limit(0)).count() == 0


def test_given_pages(spark, sf):
    """On the given pages the article element holds the article."""
    import re

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    source = {r.page_id: r.html for r in pages.collect()}
    got = extract_main_text(pages).collect()
    want = {i: " ".join(texts(m[0])) if (m := re.search(r"<article>.*?</article>", h, re.S)) else "" for i, h in source.items()}
    assert sum(r.text == want[r.page_id] for r in got) >= 0.98 * len(got)


def test_nothing_is_cut():
    """A cue after many words, a telling ancestor among many, and a name after many others all count."""
    late = " ".join(f"w{i}" for i in range(300)) + " advertisement"
    a, b = (encode(leaf_blocks(f"<p>{t}</p>"))[1][0] for t in (late, late.rsplit(" ", 1)[0]))
    assert len(a) == 301 and len(b) == 300
    wrap = "".join(f'<div class="{"x" * i}">' for i in range(1, 40))
    inner = "".join(f'<div class="{"y" * i}">' for i in range(1, 40))
    told = encode(leaf_blocks(wrap + '<div class="comments">' + inner + "text"))[0][0]
    plain = encode(leaf_blocks(wrap + "<div>" + inner + "text"))[0][0]
    assert len(set(told) - set(plain)) == 1
    many = " ".join("z" * i for i in range(1, 30))
    assert len(set(encode(leaf_blocks(f'<div class="{many} sidebar">t'))[0][0]) - set(encode(leaf_blocks(f'<div class="{many}">t'))[0][0])) == 1


def test_deep_pages():
    """Menus, adverts and comments under sixty wrappers are still told from the article."""
    article = "".join(f"<p>The {n} paragraph of the story has some words, and then it ends.</p>" for n in ("first", "second", "third", "fourth"))
    page = "<body>" + '<div class="wrapper">' * 60 + '<nav><ul><li><a href="/">Home</a></li><li><a href="/n">News</a></li></ul></nav><article><h1>The headline</h1>' + article + '</article><div class="comments">' + "<div>" * 30 + "<p>I agree with you.</p>" + "</div>" * 31 + "<footer>All rights reserved</footer>"
    want = " ".join(["The headline", *(f"The {n} paragraph of the story has some words, and then it ends." for n in ("first", "second", "third", "fourth"))])
    assert main_texts([page], trained()) == [want]
