"""Main text extraction on hand-made pages and on the given ones."""

import html
import re

import pytest

from gridsubset.llm.html_tree import extract, main_text

P = "This is a sentence with some words, a comma, and another one, long enough to count as prose."


@pytest.mark.parametrize(
    "page,text",
    [
        (None, ""), ("", ""), ("just text", "just text"), ("<p>a<p>b", "a\n\nb"),
        (f"<nav><a href=x>Home</a></nav><article><h1>T &amp; U</h1><p>{P}<p>x<br>y</p></article><footer>f, f, f, f</footer>", f"T & U\n\n{P}\n\nx y"),
        (f"<div id=sidebar><p>{P}</p></div><div class='post-content'><p>{P}</p><p>short</p></div><div class=comments><p>{P}</p></div>", f"{P}\n\nshort"),
        (f"<script>var a='</p><p>no'</script><style>p{{}}</style><main><header>menu, menu</header><p>  {P}\n</p></main><form><p>{P}</p></form>", P),
        (f"<div><div class='cookie-notice'><p>{P}</p></div><div class=story><p>{P}</p><ul><li>one<li>two</ul><table><tr><td>c1<td>c2</table></div></div>", f"{P}\n\none\n\ntwo\n\nc1\n\nc2"),
        (f"<div class=ad>{P}</div><section><p><b>{P}</b></p>", P),
        ("<p>&#65;&nbsp;&lt;b&gt; &unknown; caf&eacute;</p>", "A <b> &unknown; café"),
    ],
)
def test_pages(page, text):
    assert main_text(page) == text


def test_deep_and_broken_pages():
    assert main_text("<div>" * 5000 + P + "</div>" * 3) == P
    assert main_text("</p></div><b><p>" + P + "</b></i>") == P
    assert main_text("<p>" + P + "<![CDATA[ x ]]><!-- c -->") .startswith(P)


LINKS = "".join(f"<li><a href=/{i}>link number {i}</a></li>" for i in range(8))


@pytest.mark.parametrize(
    "page,text",
    [
        # lists, tables, small headings and a short closing section beside the main container
        (f"<div><div class=story><p>{P}</p><p>{P}</p><p>{P}</p></div><h4>More</h4><ul><li>first point</li><li>second point</li></ul><table><tr><td>a</td><td>b</td></tr></table><section><p>{P}</p></section></div>",
         "\n\n".join([P, P, P, "More", "first point", "second point", "a", "b", P])),
        # a list of links beside the main container or in it goes as a whole, one link in a list of text does not
        (f"<div><div class=story><p>{P}</p><p>{P}</p><ul>{LINKS}</ul><ul><li>plain words of a first item<li><a href=x>linked item</a></ul></div><ul>{LINKS}</ul></div>", "\n\n".join([P, P, "plain words of a first item", "linked item"])),
        # a short container without prose beside the best one is no article
        (f"<div><div class=x1><p>{P}</p><p>{P}</p><p>{P}</p></div><div class=x2>Log on</div></div>", "\n\n".join([P, P, P])),
    ],
)
def test_pages_without_article_elements(page, text):
    assert main_text(page) == text


def test_given_pages_without_their_article_element(spark):
    """The same articles where a nameless div takes the place of article and main."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").limit(100).collect()
    same = 0
    for r in pages:
        bare = re.sub(r"<(/?)(article|main)\b[^>]*>", r"<\1div>", r.html)
        same += main_text(bare) == main_text(r.html)
    assert same >= 0.9 * len(pages), same


def test_cost_is_linear_in_depth_and_unmatched_ends():
    import time

    def took(n):
        t = time.perf_counter()
        assert main_text("<div>" * n + f"<p>{P}</p>" * n + "</i></b></span>" * n) == "\n\n".join([P] * n)
        return time.perf_counter() - t

    took(500)
    assert took(8000) < 40 * max(took(1000), 0.02)


def test_given_pages_give_their_articles(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r.page_id: r for r in extract(pages).collect()}
    for r in pages.collect():
        a = r.html[r.html.index("<article>") + 9 : r.html.index("</article>")]
        blocks = [" ".join(html.unescape(re.sub("<[^>]+>", "", x.replace("<br>", " "))).split()) for x in re.split("</?(?:p|h1)>", a)]
        assert got[r.page_id].text == "\n\n".join(b for b in blocks if b)
        assert got[r.page_id].n_chars == len(got[r.page_id].text) and got[r.page_id].url == r.url


def test_rows_with_nulls_and_repeats(spark):
    df = spark.createDataFrame([(1, "u", f"<p>{P}", "t"), (1, "u", f"<p>{P}", "t"), (None, None, None, "t")], "page_id long, url string, html string, text string")
    assert sorted((r.page_id, r.text, r.n_chars) for r in extract(df).collect() if r.page_id) == [(1, P, len(P))] * 2
    assert extract(df).where("page_id is null").first().text == ""
    assert extract(df.where("false")).collect() == []
