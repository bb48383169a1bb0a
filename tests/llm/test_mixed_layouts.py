"""Hosts whose pages differ in layout, and pages without a host."""

from __future__ import annotations

from erasegb.llm import wrappers


def test_pages_without_article_keep_their_text(spark):
    host = "http://mixed.example.org/"
    body = lambda k: f"<body><div id=menu>Home</div><div class=text><p>item {k} {'and more ' * 9}</p></div><div>Same on all</div></body>"
    rows = [(k, f"{host}{k}", f"<body><article><p>story {k}</p></article><div>Same on all</div></body>") for k in range(20)]
    rows += [(20 + k, f"{host}b{k}", body(k)) for k in range(6)]
    rows += [(30 + k, f"http://bare.example.org/{k}", body(k)) for k in range(40)]
    rows += [(80 + k, f"http://bare.example.org/c{k}", f"<body><section><p>other {k} layout</p><p>of {k}</p></section></body>") for k in range(3)]
    rows += [(90, None, "<article><p>one</p></article>"), (91, None, "<div><p>two</p></div>"), (92, "no url", "<section>three</section>")]
    found = {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    item = lambda k: f"item {k} {'and more ' * 9}".strip()
    want = {k: f"story {k}" for k in range(20)} | {20 + k: item(k) for k in range(6)} | {30 + k: item(k) for k in range(40)}
    want |= {80 + k: f"other {k} layout\nof {k}" for k in range(3)} | {90: "one", 91: "two", 92: "three"}
    assert found == want
