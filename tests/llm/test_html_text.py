import html
import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from standing.llm import html_text as H


@pytest.fixture(scope="module")
def model():
    return H.trained()


def one(page, model):
    return H.main_texts([page], model)[0]


ARTICLE = "<p>The first sentence of it, with a comma. And a second one.</p><p>Another paragraph &amp; more text, of some length. It goes on.</p>"
WANT = "The first sentence of it, with a comma. And a second one.\nAnother paragraph & more text, of some length. It goes on."


@pytest.mark.parametrize(
    "before, after",
    [
        ("<nav><ul><li><a href=/a>Home</a></li><li><a href=/b>News</a></li></ul></nav>", ""), ('<div class="ad">Buy our things today. They are cheap.</div>', "<footer>&copy; site.example &middot; All rights reserved.</footer>"),
        ("<header><h1>Site</h1></header>", '<aside class="sidebar"><h3>More</h3><p>Some other text stands here. Look at it.</p></aside>'), ('<div class="cookie-notice"><p>We use cookies on this page. Do you agree?</p><button>Yes</button></div>', ""),
        ("", '<section id="comments"><h3>Comments</h3><p>I liked this very much. Thanks for it.</p><p>Me too, by the way.</p></section>'), ("<script>var x='<p>no</p>';</script><style>p{}</style><!-- <p>no</p> -->", "<form action=/s><label>Search</label><input name=q><button>Go</button></form>"),
    ],
)
def test_boilerplate_goes_and_the_article_stays(model, before, after):
    assert one(f"<html><head><title>T</title></head><body>{before}<article>{ARTICLE}</article>{after}</body></html>", model) == WANT


def test_tolerant_parsing(model):
    page = "<html><body><article><h1>A title of the page</h1><p><b>Some words of text, unclosed.<br><p>More  words\n here &amp; there. &copy &#233; &unknown;<p>Last one, done.</article><footer>&copy; x</footer>"
    assert one(page, model) == "A title of the page\nSome words of text, unclosed.\nMore words here & there. © é &unknown;\nLast one, done."
    for odd in (None, "", " ", "<", "</p>", "<p", "<!-- open", "<script>never closed", "plain text only", "<a" * 50, "<div>" * 3000 + "deep" + "</div>" * 3000):
        assert isinstance(one(odd, model), str)


def test_trees_know_pages_they_have_not_seen(model):
    x, y = H.training_rows(120, 77)
    assert ((model.probability(x) > 0.5) == y).mean() > 0.96


def test_nothing_in_boilerplate_comes_out(model):
    root = H.parse("<body><div class=sidebar><article><p>Inside it. Good text, and long enough to count.</p></article></div></body>")
    nodes = H.measured(root)
    p = np.full(len(nodes), 0.9)
    p[[i for i, m in enumerate(nodes) if m.node.attributes.get("class") == "sidebar"]] = 1e-9
    gone = H.decode(nodes, p)
    up = [m.up for m in nodes]
    assert all(gone[i] for i in range(1, len(nodes)) if gone[up[i]])


def test_given_pages(spark, model):
    rows = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    got = {r["page_id"]: r for r in H.extract(rows, model).collect()}
    for r in rows.collect():
        inner = re.search(r"<article>(.*)</article>", r["html"], re.S).group(1)
        parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " ")))).strip() for x in re.split(r"</?(?:p|h1)>", inner)]
        want = "\n".join(x for x in parts if x)
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want) and got[r["page_id"]]["url"] == r["url"]


def test_rows(spark, model):
    df = spark.createDataFrame([(1, "u", None), (None, None, ""), (1, "u", f"<article>{ARTICLE}</article>"), (1, "u", f"<article>{ARTICLE}</article>")], "page_id long, url string, html string").withColumn("text", F.lit(0))
    rows = H.extract(df, model).collect()
    assert sorted(r["n_chars"] for r in rows) == [0, 0, len(WANT), len(WANT)]
    assert H.extract(df.limit(0), model).count() == 0


@pytest.mark.parametrize("n", [199, 200, 450])
def test_siblings_count_alike_in_families_of_any_size(n):
    blocks = [f"<p>{'word ' * (k % 7)}<a href=/>{'x' * (k % 5)}</a></p>" if k % 3 else f"<div>{'y' * (k % 11)}</div>" for k in range(n)]
    nodes = H.measured(H.parse(f"<body>{''.join(blocks)}</body>"))
    family = next(m.kids for m in nodes if len(m.kids) == n)
    got = H.features_of(nodes)[family]
    at = {name: H.FEATURES.index(name) for name in ("place", "place_from_end", "sibling_text", "sibling_links", "same_tag_siblings")}
    for k, row in enumerate(got):
        near = [nodes[family[j]] for j in (k - 1, k + 1) if 0 <= j < n]
        text, tag = sum(x.text for x in near), nodes[family[k]].node.tag
        assert (row[at["place"]], row[at["place_from_end"]]) == (k, n - 1 - k)
        assert row[at["sibling_text"]] == np.log1p(text) and row[at["sibling_links"]] == sum(x.link for x in near) / max(1, text)
        assert row[at["same_tag_siblings"]] == sum(nodes[j].node.tag == tag for j in family)


def test_a_form_around_the_page_is_no_veto(model):
    page = f"<html><body><form method=post action=/x><input type=hidden name=s><nav><ul><li><a href=/a>Home</a></li></ul></nav><article>{ARTICLE}</article><footer>&copy; x</footer></form></body></html>"
    assert one(page, model) == WANT


def test_letters_that_grow_when_lowered_move_nothing(model):
    body = ARTICLE.replace("The first", "\u0130" * 300 + " The first")
    page = f"<html><body><article>{body}</article><script>var a = '<p>no</p>';</SCRIPT ><article>{ARTICLE}</article></body></html>"
    assert one(page, model) == WANT.replace("The first", "\u0130" * 300 + " The first") + "\n" + WANT


@pytest.mark.parametrize("tag", ['<p class="open>', "<p title=don't>", '<p "odd">', "<p a='b>"])
def test_quotes_without_end_leak_no_markup(model, tag):
    page = f"<html><body><article>{tag}{ARTICLE[3:]}</article></body></html>"
    assert one(page, model) == WANT


@pytest.mark.parametrize("piece", ["<p " + "a" * 100_000, '<p a="' + "x" * 100_000, "<p " + 'a="' * 50_000, "<p" + " " * 100_000 + "x", "<" * 100_000, "<!--" * 30_000, "<p a='" * 30_000, "</" * 50_000, "<p a=" * 50_000])
def test_broken_tags_take_linear_time(piece):
    def seconds(x):
        begin = time.perf_counter()
        H.parse(x + "<p>words</p>")
        return time.perf_counter() - begin

    assert min(seconds(piece), seconds(piece)) < 1.5


def test_pages_are_read_whole(spark, model):
    page = f"<html><body><article>{ARTICLE * 3000}</article><footer>&copy; x</footer></body></html>"
    df = spark.createDataFrame([(1, "u", page)], "page_id long, url string, html string")
    for c in ("n_chars", "p", "html_", "text"):
        df = df.withColumn(c, F.lit("x"))
    assert H.extract(df, model).first()["text"] == "\n".join([WANT] * 3000)
