import html
import math
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from pathplan.llm import page_text as pt


def plain(source):
    return pt.main_text(pt.parse(source), set())


CASES = {
    "": "",
    "just text &amp; more &lt;b&gt;": "just text & more <b>",
    "<p>a<b>b</b> c<br>d</p><p>e": "ab c d e",
    "<article><h1>T &am</h1><p><b>x.<br><p>y\n  z</article><footer>f</footer>": "T &am x. y z",
    "<head><title>t</title><p>no</head><body><nav><ul><li>m</ul></nav><div class='ad'>a</div><main><div><p>one<p>two</div></main>": "one two",
    "<div class='content'><p>body</p></div><div id='comments'><p>nice!</p></div><aside>s</aside>": "body",
    "<article><p>x</p><article class=comment>me too</article><form><p>q</p></form></article>": "x",
    "<script>var t='</p>';</script><style>p{}</style><p>k<!-- c <p> -->l</p>": "kl",
    "<p>1 < 2 and 3 > 2</p>": "1 < 2 and 3 > 2",
    "<ul><li>a<li>b<ul><li>c</ul><li>d</ul>": "a b c d",
    "<table><tr><td>a<td>b<tr><th>c</table>": "a b c",
    "<p>cut <a href='x": "cut",
    "<article><header><h1>H</h1></header><p>t</p></article><header>site</header>": "H t",
    "<p hidden>no</p><p style='display: none'>no</p><p>yes</p>": "yes",
    "<div role=navigation>x</div><p>y</p>": "y",
    "<p>&#65;&#x42;&nbsp;c&copy;</p>": "AB c©",
}


@pytest.mark.parametrize("source", CASES)
def test_cases(source):
    assert plain(source) == CASES[source]


def test_odd_pages_take_linear_time():
    for source in ("<" * 200_000, "<p " * 60_000, "<div>" * 60_000 + "x", "<!--" * 50_000, "</p>" * 60_000, "<p>" * 60_000, "<a b='" * 30_000, "<script>" * 30_000, "&" * 200_000):
        plain(source)


def site(n, host="h.example"):
    return [(i, f"http://{host}/{i}", f"<body><div class=top>Welcome to us</div><div class=story><p>Story {i} tells {i * 7}</p><div class=tail>All rights</div></div></body>") for i in range(n)]


def test_site_tree_drops_furniture(spark):
    pages = spark.createDataFrame([*site(20), *site(3, "few.example"), (99, None, None), (None, "http://h.example/x", ""), (5, "http://h.example/5", site(6)[5][2])], "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    rows = pt.extract_text(pages).collect()
    assert len(rows) == 26
    got = {(r.page_id, r.url): r.text for r in rows}
    assert got[(4, "http://h.example/4")] == "Story 4 tells 28"
    assert got[(1, "http://few.example/1")] == "Welcome to us Story 1 tells 7 All rights"
    assert got[(99, None)] == "" and got[(None, "http://h.example/x")] == ""
    assert pt.extract_text(pages.limit(0)).count() == 0


def test_near_copies_keep_their_article(spark):
    pages = spark.createDataFrame([(i, "http://c.example/", f"<article><h1>Same</h1><p>Same text</p><p>{i % 2}</p></article><div class=x>Same</div>") for i in range(40)], "page_id long, url string, html string")
    assert {r.text for r in pt.extract_text(pages).collect()} == {"Same Same text 0", "Same Same text 1"}


def test_importance_equals_definition(spark):
    pages = spark.createDataFrame(site(12) + site(5, "g.example"), "page_id long, url string, html string").withColumn("host", pt.host_of(F.col("url")))
    got = {(r.host, r.key): r.importance for r in pt.importance(pt.style_nodes(pages.select("host", "html"))).collect()}
    look, words, below, width = defaultdict(Counter), defaultdict(Counter), defaultdict(set), defaultdict(int)
    for _, url, source in site(12) + site(5, "g.example"):
        host, page = re.search("//([^/]*)", url)[1], pt.parse(source)
        for i, s in enumerate(page.styles):
            look[host, s.key][tuple(s.children)] += 1
            width[host, s.key] = max(width[host, s.key], len(s.children))
            if s.blocks:
                words[host, s.key][tuple(s.blocks)] += 1
                while i >= 0:
                    below[host, page.styles[i].key].add((host, s.key))
                    i = page.styles[i].parent
    def entropy(c):
        m = sum(c.values())
        return -sum(n / m * math.log(n / m, m) for n in c.values()) if m > 1 else 1.0
    for k, c in look.items():
        content = sum(sum(words[b].values()) * entropy(words[b]) for b in below[k]) / sum(sum(words[b].values()) for b in below[k])
        share = pt.DECAY ** width[k]
        want = content if not width[k] else (1 - share) * entropy(c) + share * content
        assert abs(got[k] - want) < 1e-9


def test_given_pages(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    got = {r.page_id: r.text for r in pt.extract_text(pages).collect()}
    for r in pages.collect():
        body = re.search(r"<article>(.*?)(?:</article>|\Z)", r.html, re.DOTALL)[1]
        assert got[r.page_id] == " ".join(html.unescape(re.sub(r"<(?!b>|/b>)[^>]*>", "\x00", body)).replace("<b>", "").replace("</b>", "").replace("\x00", " ").split()), r.page_id


NAMES = {
    "<body class='home has-sidebar'><p>text</p></body>": "text",
    "<html class='hidden'><body id=comments><main class='layout no-comments'><p>text</p></main></body></html>": "text",
    "<main class=sidebar><article class='related widget'><h2 id='social-impact'>Social impact</h2><p>text</p><h3 id=navigation class=menu>Navigation</h3></article></main>": "Social impact text Navigation",
    "<article><div class='hidden-gems'><p>gems</p></div><section id=navigation><p>stars</p></section></article>": "gems stars",
    "<div class='cookie-recipes'><p>Bake with <a href=x>sugar</a> for an hour</p></div>": "Bake with sugar for an hour",
    "<div class='site-footer'><a href=a>About us</a> <a href=b>Imprint</a></div><p>text</p>": "text",
    "<div class='main sidebar'><p>aside</p></div><div id=comments><p>nice</p></div><p>text</p>": "text",
    "<div class='nav-list'><a href=a>One<p>two</div><p>text</p>": "text",
}


@pytest.mark.parametrize("source", NAMES)
def test_names_condemn_only_what_they_name(source):
    assert plain(source) == NAMES[source]


DEEP = "<div>" * 60
UNCLOSED = {
    "<head><title>t</title><p>text": "text",
    "<head><meta charset=utf-8><title>t</title><style>p{}</style>plain text<p>more": "plain text more",
    **{f"<article><p>one<{t}>x<p>two</article>": "one two" for t in ("button", "select", "svg", "video", "template", "iframe", "noscript", "audio")},
    **{f"<article><p>one<{t}>x</p><p>two</p></article><div><{t}>y</{t}></div>": "one two" for t in ("button", "select", "svg", "video")},
    "<p>one<button>x</button> two<select><option>a<option>b</select> three<svg><g><path d='a'></g></svg> four": "one two three four",
    "<p>one<svg><foreignObject><p>x</p></foreignObject></svg> two<template><p>y</p></template> three": "one two three",
    "<article><p>let <math><mi>x</mi></math> be<object><p>old</p></object><canvas>drawn</canvas></article>": "let x be old drawn",
    "<article><object><p>one<canvas><p>two<math><p>three</article>": "one two three",
    f"{DEEP}<nav>menu</nav><p>text</p><div class=ad>buy</div><form>q</form><p role=navigation>r</p>": "text",
    f"<p>site</p>{DEEP}<article><h1>T</h1><p>text</p><footer>f</footer></article><p>after</p>": "T text",
    f"{DEEP}<div class=site-menu><a href=a>One</a></div><div class=hidden-gems>gems</div>": "gems",
}


@pytest.mark.parametrize("source", UNCLOSED)
def test_open_and_deep_elements_cost_no_text(source):
    assert plain(source) == UNCLOSED[source]


def test_open_elements_take_linear_time():
    for source in ("<button>" * 30_000, "<svg>" * 30_000, "<svg><p>" * 20_000, "<template>" * 30_000 + "x", "<select></select>" * 20_000, "<video><p>" * 20_000 + "</video>", DEEP + "<div class=ad-x>" * 20_000, DEEP + "<nav></nav>" * 20_000):
        plain(source)


def test_depth_adds_no_nodes():
    page = pt.parse(f"{DEEP}<nav>menu</nav><article>text</article>")
    assert len(page.styles) == pt.MOST_DEPTH + 1 and page.styles[-1].blocks == ["menu", "text"]
