"""Main text of pages: what the scan and the learned marks remove, loose markup, awkward pages, sample bounds."""

import time

import pytest
from pyspark.sql import functions as F

from viewmend.llm import common, html_text

ARTICLE = " ".join(f"word{i}" for i in range(60))


@pytest.fixture(scope="module")
def given(spark):
    pages = [r.html for r in common.table(spark, "/root/testdata/sf0.1", "pages").select("html").orderBy("page_id").collect()]
    return html_text.fit(pages[:400]), pages[400:1400]


def own_words(page, begin, end, skip):
    return [i for i in range(begin, end) if page.tokens[i].words and not skip[i]]


def test_marks_of_the_given_pages_are_learned(given, monkeypatch):
    weights, pages = given
    assert weights.aside == {"nav", "footer", "div.ad"}
    monkeypatch.setattr(html_text, "EXPECTED_NAMES", frozenset())  # nothing but the weights tells adverts from text
    removed = 0
    for text in pages:
        page = html_text.parse(text)
        gold, skip = html_text.labelled_region(page), html_text.set_aside(page, weights)
        begin, end = html_text.best_region(html_text.score(page, skip, weights.costs))
        assert own_words(page, begin, end, skip) == own_words(page, *gold, [False] * len(page.tokens))
        removed += any(t.words for t in page.tokens[:begin]) and any(t.words for t in page.tokens[end:])
    assert removed == len(pages)  # the scan itself cuts menu and advert off in front, the footer behind


def test_the_scan_alone_cuts_menus_of_pages_without_marks(given):
    weights, _ = given
    links = "".join(f"<li><a href='/{i}'>item {i}</a></li>" for i in range(30))
    page = f"<body><div><ul>{links}</ul></div><div><p>{ARTICLE}</p><p>{ARTICLE}</p></div><div><ul>{links}</ul></div></body>"
    assert not any(html_text.set_aside(html_text.parse(page), weights))
    assert html_text.main_text(page, weights) == f"{ARTICLE} {ARTICLE}"


CASES = {
    '<div style="overflow:hidden" title="The hidden cave"><p>X</p></div>': "X",
    '<div class="overflow-hidden"><p>X</p></div>': "X",
    '<div class="content with-sidebar"><p>X</p></div>': "X",
    '<div class="post has-header"><p>X</p></div>': "X",
    '<p class="notice">Read this<p>X</p>': "X",
    "<ul><li class=share>Tell all<li>X</ul>": "X",
    "<ARTICLE><P>X</P></ARTICLE><FOOTER>x y z</FOOTER>": "X",
    '<div id="main-with-sidebar"><article><p>X</p></article></div>': "X",
    "<article><header class='entry-header'><h1>Title</h1></header><p>X</p></article>": "Title X",
    "<header><h1>Site</h1></header><div><p>X</p></div>": "X",
    '<div><p>X</p></div><section class="comments"><p>first reader says much</p><p>second reader</p></section>': "X",
    '<article><p>X</p><div class="ad">buy buy</div><form>mail <input name=a></form><p>end</p></article>': "X end",
    '<article><p>X</p><div hidden>no</div><div aria-hidden="true">no</div><div style="color:red; display: none">no</div></article>': "X",
    '<article><p>X</p><textarea>a <b> c</textarea><script>if (a < b) "</p>"</script><p>end</article>': "X end",
    "<article><p>X</p><section class='comments'><article class='comment'><p>one reader</p></article><article><p>two readers</p></article></section></article>": "X",
    "<article><p>X</p></article><div id=comments><article><p>one reader says a lot of things</p></article></div>": "X",
    "<main><div class='content related'><article><p>X</p></article></div></main><div role=complementary>more to read</div>": "X",
    "<article><p title='a > b' lang=en>X</p></article>": "X",
    "<article><p class=it\"s>X</p><p>end</p></article>": "X end",
    "<b>X</b><p": "X<p",
    "<article><p>X &lt;b&gt; &amp;amp; &#233;&nbsp;&Eacute;</p></article>": "X <b> &amp; é É",
}


@pytest.mark.parametrize("page", CASES)
def test_loose_markup(given, page):
    weights, _ = given
    expected = CASES[page].replace("X", ARTICLE)
    assert html_text.main_text(page.replace("X", ARTICLE), weights) == expected
    assert html_text.main_text(page.replace("X", ARTICLE), html_text.Weights()) == expected


@pytest.mark.parametrize("part", ['<a "', '<a ="', '<a b="x" ', '<div class="x">', "<b><p>", "<b><i></u>", "<!--", "</div", "<script>", "<article><div>", "&amp"])
def test_time_is_in_proportion_to_length(given, part):
    began = time.process_time()
    html_text.main_text(part * (1_000_000 // len(part)), given[0])
    assert time.process_time() - began < 20


def test_sample_is_bounded_and_copies_count_once(spark):
    page = "<article><p>" + ARTICLE + "</p></article>"
    rows = [(i, "u", page) for i in range(50)] + [(99, "u", "<article>" + "x" * html_text.TRAINING_BYTES), (100, None, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert html_text.fit_on(pages) == html_text.fit([page])
    clash = pages.withColumn("h", F.lit(1)).withColumn("text", F.lit("t"))
    assert {(r.page_id, r.text) for r in html_text.extract(clash).collect()} >= {(0, ARTICLE), (100, "")}
