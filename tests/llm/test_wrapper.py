"""Tree matching against brute force, and main text of awkward pages."""

from __future__ import annotations

import random

from ripplerank.llm import wrapper

LABELS = ["div", "ul", "li", "p", "b"]


def tree(rnd, depth=3):
    n = wrapper.Node(rnd.choice(LABELS), "", None)
    if depth:
        n.kids = [tree(rnd, depth - 1) for _ in range(rnd.randint(0, 4))]
    return n


def best(a, b):
    """Size of the best top-down match, by trying every alignment of children."""
    if a.label != b.label:
        return 0

    def rows(i, j):
        if i == len(a.kids) or j == len(b.kids):
            return 0
        return max(rows(i + 1, j), rows(i, j + 1), best(a.kids[i], b.kids[j]) + rows(i + 1, j + 1))

    return 1 + rows(0, 0)


def test_matching_equals_brute_force(monkeypatch):
    monkeypatch.setattr(wrapper, "CELLS", 4)  # trace back by halves
    rnd = random.Random(5)
    for _ in range(300):
        a, b = tree(rnd), tree(rnd)
        a.tag = b.tag = a.label = b.label = "div"
        m = wrapper.Matcher()
        size, pairs = m.match(a, b, m.shape(a), m.shape(b))
        assert size == best(a, b) == len(pairs)
        assert all(p.label == q.label for p, q in pairs)
        assert len({id(p) for p, _ in pairs}) == len({id(q) for _, q in pairs}) == size


def test_deep_and_wide_pages():
    deep = ["<div>" * n + "same" + "</div>" * n + "<p>tail</p>" for n in (5000, 4990)]
    assert wrapper.extract(deep[0]) == "same\n\ntail"
    wrapper.induce(deep)
    rnd = random.Random(1)
    wide = ["<ul>" + "".join(f"<li>{i}</li>" if rnd.random() < 0.9 else f"<li><b>{i}</b><p>x</p></li>" for i in range(20_000)) + "</ul>" for _ in range(2)]
    assert wrapper.induce(wide)


ARTICLE = '<body><div class="top">Site name</div><article class="post"><h2>First {0}</h2><p class="legal">Kept {0}</p><p class="notice">Also {0}</p><div class="comments"><p>A reader</p></div></article><article><p class="post tags">Second {0}</p><p>A quoted line</p></article><div class="end">Site end</div></body>'


def test_all_articles_and_their_lines():
    assert wrapper.extract(ARTICLE.format(7)) == "First 7\n\nKept 7\n\nAlso 7\n\nSecond 7\n\nA quoted line"
    assert wrapper.extract("<main><h1>t</h1><article>a</article></main><article class='related'>x</article><article>b</article>") == "t\n\na\n\nb"


def run(spark, rows):
    return {r["page_id"]: r["text"] for r in wrapper.extracted(spark.createDataFrame(rows, "page_id long, url string, html string, host string, hash string, marks string, layout long")).collect()}


def test_layouts_of_a_host(spark):
    """A layout that few pages of a host have gets its template too; varying text and what lies below a template node stay."""
    page = '<body><div class="x"><p>Every page says this</p><p>Body {0}<b>more {0}</b></p></div></body>'
    other = '<body><section class="y"><p>Rare layouts say this <b>{0}</b></p><p>Other {0}</p></section></body>'
    rows = [(i, "http://h.example/a", page.format(i), "clash", "clash", "clash", 1) for i in range(40)]
    rows += [(100 + i, "http://h.example/b", other.format(i), None, None, None, None) for i in range(5)]
    rows += [(200 + i, "http://h.example/c", page.format(0), None, None, None, None) for i in range(30)]
    got = run(spark, rows)
    assert len(got) == 75
    assert got[3] == "Body 3more 3" and got[210] == "Body 0more 0" and got[102] == "2\n\nOther 2"


def test_quoted_passages_stay(spark):
    """A line that most, but not nearly all, articles of a host quote is content; a constant one is not."""
    rows = [(i, "http://q.example/", f"<article><h1>H{i}</h1><p>Constant</p>" + ("<p>Quoted</p>" if i % 10 < 7 else "") + f"<p>T{i}</p></article>", None, None, None, None) for i in range(20)]
    got = run(spark, rows)
    assert got[0] == "H0\n\nQuoted\n\nT0" and got[9] == "H9\n\nT9"


def test_awkward_rows(spark):
    rows = [(1, None, None, None, None, None, None), (None, "http://a.example", "", None, None, None, None), (2, "http://a.example", "<p>a</p" + "<b>x" * 3000, None, None, None, None), (2, "http://a.example", "x" * 400_000, None, None, None, None)]
    out = wrapper.extracted(spark.createDataFrame(rows, "page_id long, url string, html string, a string, b string, c string, d string")).collect()
    assert len(out) == 4 and {len(r["text"]) for r in out if r["page_id"] == 2} >= {400_000}
    assert wrapper.extracted(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
