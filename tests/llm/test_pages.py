"""Main text of pages."""

from __future__ import annotations

import re
from html import unescape

import pytest

from latticetext.llm import wrapper_html as W


def text(html: str) -> str:
    return W.main_text(W.Page(html))[0]


def test_table_by_a_plain_reading(spark, sf):
    """The given pages have one article each, of headings and paragraphs."""
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r for r in W.extract_text(pages).collect()}
    for r in pages.collect():
        article = re.search(r"<article>(.*?)(</article>|$)", r["html"], re.S)[1]
        blocks = (" ".join(unescape(re.sub(r"<[^>]*>", " ", s)).split()) for s in re.split(r"</?(?:p|h1)>", article))
        want = "\n\n".join(b for b in blocks if b)
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want)


def test_the_wrapper_decides(spark):
    """On most given pages every slot is judged by the host's wrapper; hosts with one page have none, and some slots stand on one page."""
    for sf, share in (("sf0.01", 0.85), ("sf0.1", 0.95)):
        got = W.extract_text(spark.read.parquet(f"/root/testdata/{sf}/pages.parquet")).collect()
        print(sf, sum(r["by_wrapper"] for r in got), len(got))
        assert sum(r["by_wrapper"] for r in got) >= share * len(got)


def test_hosts_with_and_without_articles(spark):
    """Pages with an article and without, whose adverts are marked on most pages."""
    def page(i):
        story = f"<p>Story {i} is told in words {i * 7} of its own.</p><p>It goes on {i}.</p>"
        ad = f"<div><section{' class=ad' if i else ''}>Buy {i}</section></div>"
        return i, f"http://d.example/{i}", f"<body>{ad}{f'<article>{story}</article>' if i % 2 else f'<div>{story}</div>'}<div>All rights belong to us</div></body>"

    rows = [page(i) for i in range(12)]
    got = {r["page_id"]: r for r in W.extract_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(1, 12):
        assert got[i]["text"] == f"Story {i} is told in words {i * 7} of its own.\n\nIt goes on {i}." and got[i]["by_wrapper"]


@pytest.mark.parametrize("html,want", [
    ("", ""), ("plain &amp; simple", "plain & simple"), ("<p>a<br>b  \n c</p><p>d", "a b c\n\nd"), ("<p>x &lt;b&gt; &eacute;&#233;&#x1F600; &nope; &am", "x <b> éé😀 &nope; &am"),
    ("<body><nav>menu</nav><article><h1>T</h1><p>one<p>two <b>bold</b></article><footer>f</footer>", "T\n\none\n\ntwo bold"),
    ("<article><header><h1>T</h1><p>by me</p></header><p>a</p><aside>x</aside><section id='comments'><p>c</p></section><form>f</form></article>", "T\n\na"),
    ("<main><div class='cookie-notice'>ok?</div><p>a</p><div class=ad>buy</div><script>var t='</p>';</script><style>p{}</style></main>", "a"),
    ("<article><ul><li>a<li>b</ul><table><tr><td>1<td>2<tr><td>3</table><!-- no --></article>", "a\n\nb\n\n1\n\n2\n\n3"),
    ("<p>cut off in <b>the mid", "cut off in the mid"), ("<div><p>a</p><p><a href=/x>only a link</a></p><p>text with <a>link</a></p></div>", "a\n\nonly a link\n\ntext with link"),
    ("<div><p>a</p></div><ul><li><a href=/x>one link</a><li><a href=/y>another</a></ul>", "a"), ("<p>area is <math><mi>x</mi><mo>+</mo>1</math> wide</p>", "area is x+1 wide"),
    ("<article><p>a long article, by far the longest of both on this page</p></article><article><p>short</p></article>", "a long article, by far the longest of both on this page\n\nshort"),
    ("<main><h1>Title</h1><p>lead</p><article><p>body</p></article></main>", "Title\n\nlead\n\nbody"),
    ("<article><p class='share-price'>12.5</p><div class='search-results'>found</div><p class='highlight promotion-history'>old</p><div class='share-buttons'>x</div><div id='relatedPosts'>y</div></article>", "12.5\n\nfound\n\nold"),
    ("<article><p title=\"a > b\">x</p><p title='open>y</p></article>", "x\n\ny"), ("<title>no</title><textarea>no</textarea>yes", "yes"),
    ("<div role=navigation>n</div><div hidden>h</div><div style='display: none'>d</div><p>yes</p>", "yes"),
])
def test_markup(html, want):
    assert text(html) == want


def test_deep_and_long_pages():
    assert text("<div>" * 5000 + "x" + "</div>" * 5000) == "x"
    assert text("<p>a</p><h2>b</h2>" * 3000).count("\n\n") == 5999
    W.match(W._tree(W.Page("<p>a</p><h2>b</h2>" * 300).tree()), W._tree(W.Page("<h2>b</h2><p>a</p>" * 300).tree()))


def test_constant_nodes_are_template(spark):
    def page(i, host="a.example"):
        return (i, f"http://{host}/{i}", f"<div><div>Site name and motto</div><p>Story number {i} has its own words {i * 7}.</p><div>All rights belong to us {('x', 'y')[i % 2] if i > 7 else ''}</div></div>", "extra")

    rows = [page(i) for i in range(10)] + [(20, None, None, ""), (21, "odd", "<p>lone page</p>", ""), (22, "http://a.example/22", "", "")] + [page(3)]
    got = {r["page_id"]: r["text"] for r in W.extract_text(spark.createDataFrame(rows, "page_id long, url string, html string, host string")).collect()}
    assert got[3] == "Story number 3 has its own words 21." and got[20] == "" and got[21] == "lone page" and got[22] == ""


def test_copies_have_one_vote_and_articles_none(spark):
    same = [(i, "http://b.example/x", "<div>Only text</div>", 0) for i in range(50)]
    art = [(100 + i, "http://c.example/x", f"<article><p>Near copy text</p><p>{i}</p></article>", 0) for i in range(20)]
    got = {r["page_id"]: r["text"] for r in W.extract_text(spark.createDataFrame(same + art, "page_id long, url string, html string, n int")).collect()}
    assert got[7] == "Only text" and got[105] == "Near copy text\n\n5"


def test_templates_beyond_the_broadcast_bound(spark, sf, monkeypatch):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    want = sorted(W.extract_text(pages).collect())
    monkeypatch.setattr(W, "BROADCAST_BYTES", 0)
    assert sorted(W.extract_text(pages).collect()) == want


def test_simple_tree_matching():
    a, b = ("r", 0, (("x", 1, ()), ("y", 2, (("z", 3, ()),)))), ("r", 0, (("y", 1, (("z", 2, ()),)), ("x", 3, ())))
    n, pairs = W.match(a, b)
    assert n == 3 and dict(pairs) == {0: 0, 2: 1, 3: 2}
    assert W.match(a, ("q", 0, ())) == (0, [])


def test_empty_table(spark):
    assert W.extract_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
