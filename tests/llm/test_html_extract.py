import html
import itertools
import re

import numpy as np
import pytest

from basketflow.llm import html_extract, html_pages
from basketflow.session import table


def enumerated(forest, model):
    """Marginals by all labellings of a small tree."""
    n, score = len(forest.kind), forest.scores(model.unary)
    weight = {}
    for y in itertools.product((0, 1), repeat=n):
        w = sum(score[i] - (1e3 if forest.root[i] else 0) for i in range(n) if y[i])
        w += sum(model.pair[forest.kind[i], y[forest.parent[i]], y[i]] for i in range(n) if not forest.root[i])
        weight[y] = np.exp(w)
    z = sum(weight.values())
    return [sum(w for y, w in weight.items() if y[i]) / z for i in range(n)]


@pytest.mark.parametrize("seed", range(10))
def test_message_passing_equals_enumeration(seed):
    rng = np.random.default_rng(seed)
    model = html_extract.TreeModel(rng.standard_normal(html_extract.DIMS), rng.standard_normal((len(html_extract.KINDS) + 1, 2, 2)))
    forest = html_extract.Forest([html_extract.Page('<div class="ad">a<p>b<b>c</b></p><ul><li>x<li>y</ul></div><nav>n</nav><p>z')])
    p, joint = model.marginals(forest)
    assert np.allclose(p, enumerated(forest, model))
    inner = ~forest.root
    assert np.allclose(joint[inner].sum(1)[:, 1], p[inner])


def test_held_out_pages():
    rng = np.random.default_rng(4711)
    model = html_extract.trained()
    pages = [html_extract.Page(html_pages.page(rng)) for _ in range(150)]
    forest = html_extract.Forest(pages)
    p, _ = model.marginals(forest)
    right = [page.text(p[a:z] >= 0.5) == page.text(np.array(page.label) == 1) for page, a, z in zip(pages, forest.at, forest.at[1:], strict=False)]
    assert np.mean(right) > 0.95


@pytest.mark.parametrize(
    ("markup", "text"),
    [
        (None, ""), ("", ""), ("<", ""), ("<!-- ", ""), ("<article><p>a  b\n c<p>d<br>e &amp; &#233; &eacute;", "a b c\nd e & é é"),
        ("<nav><ul><li><a>x</a></ul></nav><article><h1>T</h1>one <b>two</b> <script>if (a</p>b) {}</script>three</article><footer>f</footer>", "T\none two three"),
        ('<article><p>x</p><div class="ad">buy</div><p>y</article><div class="comments"><p>c</div>', "x\ny"),
        ("<article>" + "<p>" + "w " * 100_000 + "</article>", " ".join(["w"] * 100_000)),
        ("<article>\u0130\u0130<style>\u0130 b{}</STYLE >x<script>y", "\u0130\u0130x"),
        ("<article>" + "<b>" * 3000 + "deep", "deep"),
    ],
)
def test_odd_pages(markup, text):
    assert html_extract.main_texts([markup], html_extract.trained()) == [text]


def expected(markup):
    """The one layout of the given table, read by patterns."""
    m = re.search(r"<article>(.*?)(?:</article>|$)", markup, re.S)
    blocks = [" ".join(html.unescape(re.sub("</?b>", "", re.sub("<br>", " ", x))).split()) for x in re.split("</?(?:p|h1)>", m[1] if m else "")]
    return "\n".join(b for b in blocks if b)


def test_whole_table(spark):
    pages = table(spark, "/root/testdata/sf0.01", "pages")
    want = {r["page_id"]: expected(r["html"]) for r in pages.collect()}
    got = html_extract.extract(pages).collect()
    assert {r["page_id"]: r["text"] for r in got} == want and all(r["n_chars"] == len(r["text"]) for r in got)
    assert html_extract.extract(pages.limit(0)).count() == 0


def test_repeated_rows_rows_without_an_id_and_clashing_columns(spark):
    page = "<html><body><div class='article'><h1>Title of it</h1><p>" + "Some words of the story. " * 12 + "</p></div></body></html>"
    rows = [(1, "u", page, "t", 5), (1, "u", page, "t", 5), (None, None, page, "t", 5), (2, "u", None, "t", 5), (3, "u", "", "t", 5)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")
    got = html_extract.extract(df).collect()
    texts = {r["text"] for r in got if r["page_id"] in (1, None)}
    assert len(got) == 5 and len(texts) == 1 and all(r["n_chars"] == len(r["text"]) for r in got)
    assert [r["text"] for r in got if r["page_id"] in (2, 3)] == ["", ""]
