"""Extraction from pages with known articles; alignment against the quadratic table."""

import random

from blockfold.llm import html


def lcs(a, b):
    t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
    return t[-1][-1]


def test_alignment_is_longest():
    r = random.Random(4)
    for _ in range(300):
        a, b = ([r.choice("abcd") for _ in range(r.randint(0, 12))] for _ in range(2))
        got = sorted(html.shared(a, b))
        assert len(got) == lcs(a, b)
        it = iter(b)
        assert all(a[i] in it for i in got)


def text(page, gone=frozenset()):
    return html.main_text(html.blocks(page), set(gone))


def test_article_of_given_form():
    page = (
        '<!DOCTYPE html><html lang="en"><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/x">x</a></li></ul></nav><!-- ad --><div class="ad">Buy</div>'
        "<article><h1>A &amp; b&am</h1><p><b>one<br><p>two \n\t three&nbsp;4</p><p></p><div class='notice'>N</div><p>&lt;b&gt; five</p><section id=\"comments\"><p>hey</p></section><aside>s</aside></article><footer>f</footer></body></html>"
    )
    assert text(page) == "A & b&am\none\ntwo three 4\n<b> five"


def test_cut_off_and_odd():
    assert text(None) == text("") == "" and text("plain & text") == "plain & text"
    assert text("<article><p>a</p><p>b<foot") == "a\nb" and text('<main><p>x <a href="q') == "x"
    assert text("<main><ul><li>one<li>two<ul><li>in</ul></ul>t<script>bad</main>") == "one\ntwo\nin\nt"
    assert text("<main>" + "<div>" * 5000 + "deep") == "deep"
    assert text("<article><form><p>q</p></form><p>a<span class='ad'>x</span> b</p></article>") == "a b"


def test_pages_without_article_lose_shared_lines(spark):
    def page(body):
        return f"<html><body><div>Site</div><nav>n</nav><p>{body}</p><div>end</div></body></html>"

    rows = [(i, f"http://h.x/a/{i}", page(f"own {i}"), 1) for i in range(3)] + [(9, "http://other.y/", page("alone"), 1), (10, None, None, 1), (3, "http://h.x/a/1", "<article>Site</article>", 1)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text int").coalesce(1)
    got = {r.page_id: r for r in html.extract(df).collect()}
    assert [got[i].text for i in (0, 2)] == ["own 0", "own 2\nend"]  # the last one's neighbour is page 3
    assert got[9].text == "Site\nalone\nend" and got[9].partner_id is None and got[10].text == "" and got[3].text == "Site"
    assert all(r.n_chars == len(r.text) for r in got.values()) and html.extract(df.limit(0)).count() == 0


def test_given_pages(spark):
    import re
    from html import unescape

    for r in html.op10_nearest_url_differencing(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*?)(?:</article>|<footer>|$)", r.html, re.S)[1]
        lines = [" ".join(unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?(?:p|h1)>", inner)]
        assert r.text == "\n".join(x for x in lines if x)


def test_partners_across_ranges_brute(spark):
    """Partners, texts and counts as a plain loop over the sorted pages gives them, wherever the order is cut."""
    rows = [(i, f"http://{'ab'[i % 2]}.x/{i % 3}/{i % 5}/{i}", f"<div>Site {i % 2}</div><p>own {i}</p><div>end {i % 7}</div>" + "<article><p>Site 1</p><p>z</p></article>" * (i % 4 == 0)) for i in range(40)]
    rows += [(99, "http://c.x/", "<p>one</p>"), (None, "http://d.x/1", "<p>m</p><p>n</p>"), (7, "http://d.x/1", "<p>m</p><p>o</p>"), (7, "http://d.x/1", "<p>m</p><p>o</p>"), (50, None, None), (51, None, "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    cut = lambda url: (url.split("/")[2], "/" + url.split("/", 3)[3]) if url else ("", "")
    order = sorted(((*cut(u), i is not None, i or 0, i, u, h) for i, u, h in rows), key=lambda x: x[:4])
    want = []
    for at, (host, path, _, _, i, u, h) in enumerate(order):
        near = [o for o in order[max(0, at - 1) : at] + order[at + 1 : at + 2] if o[0] == host]
        other = max(near, key=lambda o: html._prefix(o[1], path), default=None)
        own = html.blocks(h)
        gone = html.shared([t for t, _ in own], [t for t, _ in html.blocks(other[6])]) if other else set()
        has = any(z == "main" for _, z in own)
        text = "\n".join(t for k, (t, z) in enumerate(own) if z == "main" or z == "open" and not has and k not in gone)
        want.append((i, u, text, len(text), len(own), len(gone), sum(own[k][1] != "main" for k in gone), other[4] if other else None))
    shown = lambda found: sorted(map(repr, found))
    for size in (3, 11, 500):
        assert shown(tuple(r) for r in html.extract(df, range_rows=size).collect()) == shown(want)


def test_alignment_takes_part_in_the_given_pages(spark):
    r = html.op10_nearest_url_differencing(spark, "/root/testdata/sf0.01").selectExpr("sum(n_aligned_away) as a", "count(*) as n").first()
    assert r.n == 250 and r.a > 0
