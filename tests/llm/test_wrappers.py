"""Main text by wrappers: worked shapes, odd pages, and the given pages against a plain reading of their markup."""

from __future__ import annotations

import html
import re

from erasegb.llm import wrappers

SCHEMA = "page_id long, url string, html string, host string, content string"


def plainly(page):
    article = re.search(r"<article>(.*)</article>", page or "", re.S)
    parts = re.split(r"</?(?:h1|p)>", article[1]) if article else []
    texts = [" ".join(html.unescape(re.sub(r"<[^>]+>", " " if "br" in p else "", p)).split()) for p in (re.sub(r"</?b>", "", x) for x in parts)]
    return "\n".join(t for t in texts if t)


def test_given_pages(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/pages.parquet").collect()
    found = {r.page_id: r for r in wrappers.op1_wrapper_extraction(spark, sf_dir).collect()}
    assert len(found) == len(rows)
    for r in rows:
        assert found[r.page_id].text == plainly(r.html) and found[r.page_id].n_chars == len(found[r.page_id].text) and found[r.page_id].url == r.url


ARTICLE = """<html><head><title>No</title><style>p{}</style></head><body><header class="site">Top</header><div class="cookie-notice">Accept</div>
<main><header><h1>Head &amp; line</h1></header><p>One <b>bold</b>
 word.<p>Two<br>lines<ul><li>a<li>b</ul><aside>Aside</aside><form>Mail <input name=x></form><script>if (a<b) "</p>"</script>
<div class="comments"><p>First!</p></div><!-- gone <p>x</p> --></main><nav>Menu</nav><footer>Foot</footer></body></html>"""
BARE = "<body><div id=menu><a>Home</a></div><div id=text><p>{0} is here</p><p>and more of {0}</p></div><div>Same on all</div></body>"


def test_odd_pages(spark):
    host = "http://h.example.org/"
    rows = [(1, host + "1", ARTICLE), (2, host + "2", None), (3, host + "3", ""), (4, None, ARTICLE), (5, "not a url", "plain words"), (6, host + "6", "<article><p>" + "long " * 50_000)]
    rows += [(10 + i, f"https://bare.example.org/{i}", BARE.format(f"item {i} " * 20)) for i in range(8)] + [(1, host + "1", ARTICLE)]
    docs = spark.createDataFrame([(*r, "clash", "clash") for r in rows], SCHEMA)
    found = sorted((r.page_id, r.text) for r in wrappers.extract(docs).collect())
    want = "Head & line\nOne bold word.\nTwo lines\na\nb"
    assert found[:7] == [(1, want), (1, want), (2, ""), (3, ""), (4, want), (5, ""), (6, ("long " * 50_000).strip())]
    for k, text in found[7:]:
        name = f"item {k - 10} " * 20
        assert text == f"{name.strip()} is here\nand more of {name.strip()}"
    assert wrappers.extract(docs.limit(0)).count() == 0


def test_alignment_finds_optional_repeated_and_slots():
    shape = lambda page: wrappers.shape_of(wrappers.stream(page))
    one = shape("<body><h1>a</h1><p>b</p><p>c</p></body>")
    two = shape("<body><p>only</p><div>extra</div></body>")
    joined = wrappers.align(one, two)
    kinds = {x[1][0]: x[0] for x in joined if not isinstance(x, str)}
    assert kinds == {"h1": "?", "p": "+", "div": "?"}
    assert set(wrappers.paths_of(joined)) == {"body/h1", "body/p", "body/div"}


def test_fold():
    assert wrappers.fold(["p", "#p", "/p"] * 3) == [["+", ["p", "#p", "/p"]]]
    assert wrappers.fold(["li", "a", "/a", "/li"] * 2 + ["hr"]) == [["+", ["li", "a", "/a", "/li"]], "hr"]
