"""Main text of pages against the known text of generated ones."""

import random

import pytest

from overlapkit.llm import html_text

TREE = html_text.grow_tree(html_text.LABELLED)


def used(tree) -> set[str]:
    return set() if isinstance(tree, int) else {html_text.FEATURES[tree[0]]} | used(tree[2]) | used(tree[3])


def test_words_and_densities_of_neighbours_decide():
    assert len(html_text.LABELLED) > 300
    assert {"words", "density"} <= used(TREE) and used(TREE) & {"words_before", "words_after"} and used(TREE) & {"density_before", "density_after"}
    assert html_text.FEATURES[TREE[0]] in html_text.FEATURES[:6]  # no name or element comes first


@pytest.mark.parametrize("style", ["elements", "names", "bare", "plain"])
def test_new_pages_of_each_style(style):
    rng, n, wrong, lost = random.Random(1234), 0, 0, 0
    for _ in range(150):
        blocks = html_text.blocks_of(html_text.labelled_page(rng, style))
        for b, row in zip(blocks, html_text.features_of(blocks)):
            main, kept = html_text.MAIN in b.text, html_text.decide(TREE, row)
            n, wrong, lost = n + 1, wrong + (main != kept), lost + (main and not kept)
    assert wrong <= 0.004 * n and lost <= 0.004 * n


def test_article_text_before_links_stays():
    long = "word " * 30
    for page in (
        f"<article><p>{long}</p><p>Short last one.</p></article><div><a>Next post</a></div>",
        f"<article><p>{long}</p><ul><li>item one here</li></ul></article><ul><li><a>x y</a></li><li><a>z</a></li></ul>",
        f"<div><p>{long}</p><p>{long} END.</p></div><div><a href=x>Next</a></div><div><a href=y>More posts</a></div>",
    ):
        links = page.index("<div><a" if "<div><a" in page else "<ul><li><a")
        want = " ".join(html_text.html.unescape(__import__("re").sub("<[^>]+>", " ", page[:links])).split())
        assert html_text.extract_text(page, TREE) == want


@pytest.mark.parametrize("name", ["button", "select", "iframe", "object", "noscript", "svg", "canvas", "template", "title", "textarea"])
def test_elements_left_open(name):
    text = "all of this text belongs to the article and must stay where it is"
    assert text in html_text.extract_text(f"<body><article><{name}><p>{text}</p><p>{text}</p></article>", TREE)
    assert "gone" not in html_text.extract_text(f"<article><p>{text}</p><{name}>gone</{name}><p>{text}</p></article>", TREE)


def test_names_on_the_body_say_nothing():
    text = "all of this text belongs to the article and must stay where it is"
    page = f'<body class="has-sidebar nav-open"><div class="post sidebar"><p>{text}</p></div><div class="entry-content"><div class="entry-header"><h1>Head</h1></div><p>{text}</p><p>a</p></div><div id="comments"><p>{text}</p></div></body>'
    assert html_text.extract_text(page, TREE) == f"Head {text} a"


def test_table_of_pages(spark):
    body = "<article><p>" + "w&eacute; " * 30 + "</p></article>"
    huge = "<article>" + "<p>many words stand here in each of the parts</p>" * 30_000 + "</article>"
    rows = [(1, "u", body, "x", 1), (1, "u", body, "x", 1), (2, None, None, None, None), (None, "v", "", "", 0), (3, "w", huge, "", 0), (4, "z", "<p", "", 0)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")
    got = html_text.extract(df).collect()
    by = {r.page_id: r for r in got}
    assert len(got) == 6 and by[1].text == " ".join(["wé"] * 30) and by[1].n_chars == 89
    assert by[2].text == by[None].text == by[4].text == "" and by[3].text == " ".join(["many words stand here in each of the parts"] * 30_000)
    assert html_text.extract(df.limit(0)).count() == 0
    kept = html_text.extract(df, keep=("page_id", "text", "n_chars"))
    assert kept.columns == ["page_id", "text", "n_chars", "text_", "n_chars_"] and kept.where("page_id = 1").first().text == "x"


def test_registered_query_on_the_given_pages(spark, sf):
    """The given pages hold their text in one article element: its text by plain markup removal."""
    import html
    import re

    from overlapkit.llm.queries import op5_html_text

    got = {r.page_id: r.text for r in op5_html_text(spark, sf).collect()}
    for r in spark.read.parquet(f"{sf}/pages.parquet").collect():
        inner = re.search("<article>(.*?)</article>", r.html, re.S)[1]
        assert got[r.page_id] == " ".join(html.unescape(re.sub("</?(?:p|h1|br)>", " ", inner).replace("<b>", "").replace("</b>", "")).split())
