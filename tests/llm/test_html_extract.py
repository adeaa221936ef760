import html
import re
import time

import pyarrow.parquet as pq
import pytest

from minimax_cuts.llm.html_extract import extract, main_text
from minimax_cuts.llm.queries import op3_main_text

SF = "/root/testdata/sf0.001"
PROSE = "A paragraph with several words, some commas, and enough of both to count as prose in an article."


def page(body, head="<title>t</title><style>p{}</style>"):
    return f"<!DOCTYPE html><html><head>{head}</head><body>{body}</body></html>"


@pytest.mark.parametrize("furniture", [
    "<nav><ul><li><a href='/'>Home</a></li></ul></nav>", "<header><h1>Site</h1></header>", "<footer><p>&copy; all, of, it</p></footer>",
    f"<aside><p>{PROSE}</p></aside>", f"<div class='sidebar left'><p>{PROSE}</p></div>", "<div class=\"ad\">Buy, now, this</div>",
    f"<div id='cookie-notice'><p>{PROSE}</p></div>", f"<section class='comments'><p>{PROSE}</p><p>{PROSE}</p></section>", "<form><p>Sign, in</p><input name=q></form>",
    "<script>var t='</p>';</script>", "<!-- a, comment -->", "<div role='navigation'>a</div>", "<div style='display:none'>gone</div>", "<noscript>no</noscript>", "<ul class='breadcrumbs'><li>a</li></ul>",
])
@pytest.mark.parametrize("frame", ["<article>{}</article>", "<main>{}</main>", "<div class='content'>{}</div>", "<div>{}</div>"])
def test_furniture_goes(furniture, frame):
    body = frame.format(f"<h2>Title</h2><p>{PROSE}</p><p>{PROSE}</p>")
    assert main_text(page(furniture + body + furniture)) == f"Title\n{PROSE}\n{PROSE}"


def test_furniture_inside_the_article():
    inner = f"<h1>T</h1><p>{PROSE}</p><div class='share'>Share, this</div><script>x</script><p>Short.</p><div class='comments'><p>{PROSE}</p></div>"
    assert main_text(page(f"<article>{inner}</article>")) == f"T\n{PROSE}\nShort."


def test_blocks_and_references():
    body = f"<article><p>a&nbsp;&amp;&lt;b&gt; &#233;&#x4e2d;<br>c</p><ul><li>one<li>two</ul><table><tr><td>x<td>y</table><p>{PROSE}</article>"
    assert main_text(page(body)) == f"a &<b> é中 c\none\ntwo\nx y\n{PROSE}"


def test_broken_markup():
    assert main_text(f"<p>{PROSE}<p>{PROSE}<b") == f"{PROSE}\n{PROSE}"
    assert main_text(page(f"<article><p><b>x, y<br><p>{PROSE}</p></article>")) == f"x, y\n{PROSE}"
    assert main_text(page(f"<nav><ul><li>menu<article><p>{PROSE}</p></article>")) == PROSE
    assert main_text("plain text, no markup") == "plain text, no markup"
    assert main_text("<") == "<" or main_text("<") == ""
    assert main_text(page("<div>" * 3000 + f"<p>{PROSE}</p>" + "</div>" * 3000)) == PROSE


def test_table(spark):
    rows = op3_main_text(spark, SF).collect()
    html = {r.page_id: r.html for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    assert len(rows) == len(html)
    for r in rows:
        assert r.n_chars == len(r.text) and "<" not in r.text and "track(0)" not in r.text
        assert r.text and "©" not in r.text.replace("&copy;", "")


def test_defined_cases(spark):
    rows = [(1, "u", None), (2, None, ""), (None, "u", f"<p>{PROSE}</p>"), (3, "u", "<p></p>"), (3, "u", "<p></p>"), (4, "u", f"<article>{'<p>' + PROSE + '</p>'} {'<p>x, y</p>' * 20000}</article>")]
    pages = spark.createDataFrame([(*r, "t", 5) for r in rows], "page_id long, url string, html string, text string, n_chars int")
    out = extract(pages).collect()
    assert [r.n_chars for r in out] == [0, 0, len(PROSE), 0, 0, len(PROSE) + 20000 * 5]
    assert extract(pages.limit(0)).collect() == []


def plain_text(page):
    """The tables' pages have one article of headings and paragraphs: what stands between its tags."""
    inside = re.search(r"<article>(.*?)</article>", page, re.S)[1]
    parts = re.split(r"</?(?:p|h1)>", re.sub(r"</?b>", "", inside.replace("<br>", " ")))
    texts = [" ".join(html.unescape(x).split()) for x in parts]
    return "\n".join(x for x in texts if x)


def test_table_equals_brute_force(spark):
    pages = pq.read_table("/root/testdata/sf0.01/pages.parquet").to_pylist()
    want = {(r["page_id"], r["url"], plain_text(r["html"]), len(plain_text(r["html"]))) for r in pages}
    got = [tuple(r) for r in op3_main_text(spark, "/root/testdata/sf0.01").collect()]
    assert len(got) == len(pages) and set(got) == want


LINKS = "".join(f"<li><a href='/{i}'>Source number {i}</a></li>" for i in range(4))
LINES = "\n".join(f"Source number {i}" for i in range(4))


def test_lists_of_links():
    assert main_text(page(f"<article><h1>T</h1><p>{PROSE}</p><ul>{LINKS}</ul></article>")) == f"T\n{PROSE}\n{LINES}"
    inner = f"<ul>{LINKS}</ul><p>{PROSE}</p><ul>{LINKS}</ul><p>{PROSE}</p><ul>{LINKS}</ul>"
    assert main_text(page(f"<div>{inner}</div>")) == f"{PROSE}\n{LINES}\n{PROSE}"


@pytest.mark.parametrize("name", ["share", "notice", "tag", "related", "login", "share-price", "search notice-board"])
def test_prose_of_any_class_stays(name):
    assert main_text(page(f"<article><p>{PROSE}</p><p class='{name}'>{PROSE}</p><h2 id='{name}'>H</h2></article>")) == f"{PROSE}\n{PROSE}\nH"
    assert main_text(page(f"<article><p>{PROSE}</p><p class='ad'>{PROSE}</p></article>")) == PROSE


@pytest.mark.parametrize("body", [
    "<article><header>" + "<div>" * 50_000 + "<h2>H</h2>" + "</div>" * 50_000 + f"</header><p>{PROSE}</p></article>",
    "<article><p>" + "<b>" * 50_000 + f"{PROSE}</p>" + "</i>" * 50_000 + "</article>",
    "<article><p>" + PROSE + "</p>" + "<svg>" * 100_000 + "</article>", "<article><p>" + PROSE + "</p>" + "<a \"" * 100_000 + "</article>",
    "<article><p>" + PROSE + "</p>" + "<!-- " * 100_000, "<article><p>" + PROSE + "</p>" + "<ul><li>" * 30_000 + "</article>", "<" * 1_000_000, "&" * 1_000_000, "<p>" * 300_000,
])
def test_large_and_broken_pages_end_soon(body):
    began = time.perf_counter()
    text = main_text(page(body))
    assert time.perf_counter() - began < 20
    assert PROSE in text or "<article>" not in body
