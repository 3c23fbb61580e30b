"""Main text of pages: known layouts, decoding, odd markup."""

import itertools
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from edgeloom.llm import boosting, html_extract, html_samples


def test_pages_with_article(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    rows = html_extract.extract(pages).join(pages.select("page_id", "html"), "page_id").collect()
    assert len(rows) == pages.count()
    for r in rows:
        inside = re.search(r"<article>(.*)</article>", r.html, re.S)[1]
        assert r.text == "\n\n".join(t for _, t in html_extract.parse(inside).blocks) and r.n_chars == len(r.text)


def test_held_out_layouts():
    rng, same = np.random.default_rng(1234), 0
    for _ in range(100):
        html = html_samples.write_page(rng)
        page = html_extract.parse(html)
        same += html_extract.main_texts([html], html_extract.model())[0] == "\n\n".join(t for (_, t), m in zip(page.blocks, page.main) if m)
    assert same >= 93


@settings(max_examples=60, deadline=None)
@given(st.lists(st.floats(0.01, 0.99), min_size=1, max_size=9), st.randoms())
def test_decode_is_most_likely(probability, random):
    n = len(probability)
    parent, path = [-1], [0]
    for i in range(1, n):  # a random tree in document order
        path = path[: random.randint(1, len(path))]
        parent.append(path[-1])
        path.append(i)
    end = [max([i] + [j for j in range(n) if _below(j, i, parent)]) + 1 for i in range(n)]
    p = np.array(probability)
    got = html_extract.decode(p, np.array(parent), np.array(end))
    cost = lambda k: -np.log(np.where(k, p, 1 - p)).sum()
    best = min(cost(np.array(k)) for k in itertools.product([False, True], repeat=n) if k[0] and all(not k[i] or k[parent[i]] for i in range(1, n)))
    assert abs(cost(got) - best) < 1e-9


def _below(j, i, parent):
    while j > i:
        j = parent[j]
    return j == i


def test_blocks_and_references():
    page = html_extract.parse("<div>a &amp;\n b<br>c<p>d&nbsp;e<script>x<p></script> f<li>g<li>h</div>tail<!-- <p> no -->")
    assert [t for _, t in page.blocks] == ["a & b c", "d e f", "g", "h", "tail"]
    for odd in ("", "<", "<p", "<!--", "</p>", "<a href='>x", "<script>", "<p>" * 3000, "<![CDATA[x"):
        html_extract.parse(odd)


def test_odd_rows(spark):
    pages = spark.createDataFrame([(1, None, None, "x"), (2, "u", "", "x"), (None, "u", "<p>", "x")], "page_id long, url string, html string, text string")
    assert {(r.page_id, r.text, r.n_chars) for r in html_extract.extract(pages).collect()} == {(1, "", 0), (2, "", 0), (None, "", 0)}
    assert html_extract.extract(pages.limit(0)).count() == 0


def test_boosting_learns_a_rule():
    rng = np.random.default_rng(0)
    x = rng.random((2000, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.3)).astype(float)
    trees = boosting.fit(x, y, trees=40, depth=3)
    z = rng.random((500, 4))
    assert ((trees.probability(z) > 0.5) == ((z[:, 0] > 0.5) ^ (z[:, 1] > 0.3))).mean() > 0.95
