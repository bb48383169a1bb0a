"""What the wrapper itself decides: template texts, slots of equal paths, pages without telling elements."""

from __future__ import annotations

from erasegb.llm import wrappers

SCHEMA = "page_id long, url string, html string"


def extracted(spark, pages, host="http://slots.example.org/"):
    return {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame([(k, f"{host}{k}", p) for k, p in pages.items()], SCHEMA)).collect()}


def story(k, n=3):
    return [f"paragraph {i} of story {k} " + "with its own words " * 4 for i in range(n)]


def test_template_text_inside_an_article_goes(spark):
    pages = {k: f"<article><h1>title {k}</h1><p>{story(k)[0]}</p><div class=xyz>Buy our things</div><p>{story(k)[1]}</p><p>Join the list</p></article>" for k in range(20)}
    found = extracted(spark, pages)
    assert found == {k: "\n".join([f"title {k}", *(" ".join(t.split()) for t in story(k)[:2])]) for k in range(20)}


def plain(k):
    """No article, no class: links, on every other page one of two offers, the story, and varying teasers."""
    offer = f"<div><div>Offer of the house</div><div>Act now, offers end soon and never return</div></div>" if k % 2 else ""
    body = "".join(f"<p>{t}</p>" for t in story(k, 2 + k % 3))
    return f"<body><div><a href=/>Home</a></div>{offer}<div>{body}</div><div><div>teaser {k}</div><div>next {k}</div></div></body>"


def test_sites_without_article_and_telling_classes(spark, monkeypatch):
    pages = {k: plain(k) for k in range(24)}
    want = {k: "\n".join(" ".join(t.split()) for t in story(k, 2 + k % 3)) for k in range(24)}
    assert extracted(spark, pages) == want


def test_alignment_decides_what_an_optional_block_is(monkeypatch):
    """Offers of one text, before the text of some pages and after that of others: no page has both, the wrapper does."""

    def page(k):
        before = "<div>Offers " + "of the house " * 30 + "</div>" if k % 3 == 1 else ""
        after = "<div>Terms " + "of the house " * 30 + "</div>" if k % 3 == 2 else ""
        return f"<body>{before}<h2>head {k}</h2><div>words {k} " + "of its own " * 5 + f"</div><h3>end {k}</h3>{after}</body>"

    def texts():
        shapes: dict = {}
        for k in range(24):
            tokens = wrappers.stream(page(k))
            shape, leaves = wrappers.laid_out(tokens)
            entry = shapes.setdefault(wrappers.json.dumps(shape), [0, {}])
            entry[0] += 1
            held = [t for _, t in tokens if t is not None]
            for leaf, t in zip(leaves, held, strict=True):
                m = wrappers.mark(t)
                entry[1][str(leaf)] = wrappers.joined_slots(entry[1].get(str(leaf)), [m, m, [wrappers.mark("\n".join(held))]])
        wrapper = wrappers.infer([(s, n, t) for s, (n, t) in shapes.items()])
        out = {}
        for k in range(24):
            tokens = wrappers.stream(page(k))
            shape, leaves = wrappers.laid_out(tokens)
            kinds = wrappers.judged(shape, wrapper)
            out[k] = wrappers.main_text(tokens, [kinds[leaf] for leaf in leaves])
        return out

    want = {k: f"head {k}\nwords {k} " + ("of its own " * 5).strip() + f"\nend {k}" for k in range(24)}
    assert texts() == want
    monkeypatch.setattr(wrappers, "align", lambda wrapper, sample: wrapper)
    assert texts() != want


def test_copies_are_no_template(spark):
    page = "<article><h1>One story</h1><p>copied to many places</p></article>"
    assert set(extracted(spark, dict.fromkeys(range(30), page)).values()) == {"One story\ncopied to many places"}


def test_notices_that_vary_stay_and_others_go(spark):
    pages = {k: f"<main><p class=notice>update {k} of this report</p><p>text {k}</p></main>" for k in range(8)}
    assert extracted(spark, pages) == {k: f"update {k} of this report\ntext {k}" for k in range(8)}
    pages = {k: f"<main><p class=notice>we use cookies</p><p>text {k}</p></main>" for k in range(8)}
    assert extracted(spark, pages) == {k: f"text {k}" for k in range(8)}


def test_open_quotes_and_long_periods():
    tokens = wrappers.stream('<p>go <a href="foo>there</a> now</p>')
    assert "".join(t or "" for _, t in tokens) == "go there now"
    unit = [x for i in range(40) for x in (f"t{i}", f"#t{i}", f"/t{i}")]
    assert wrappers.fold(unit * 3 + ["hr"]) == [["+", unit], "hr"]
    draw = wrappers.np.random.default_rng(3)
    for _ in range(200):
        page = "".join(draw.choice(["<p>a</p>", "<h2>b</h2>", "<ul><li>c<li>d</ul>", "<div><p>e</p></div>"], draw.integers(0, 14)))
        tokens = wrappers.stream(page)
        shape, leaves = wrappers.laid_out(tokens)
        assert [list(wrappers.leaves_of(shape))[k] for k in leaves] == [t for t, text in tokens if text is not None]


def test_pages_of_one_structure_are_laid_out_once(monkeypatch):
    folded, calls = wrappers.folded, []
    monkeypatch.setattr(wrappers, "folded", lambda tokens: calls.append(1) or folded(tokens))
    page = lambda k: f"<section><h4>laid out {k}</h4><p>a {k}</p><p>b {k}</p></section>"
    found = [wrappers.laid_out(wrappers.stream(page(k))) for k in range(50)]
    assert len(calls) == 1 and all(x == found[0] for x in found)
    long = wrappers.stream("".join(f"<h5>{k}</h5><hr>" for k in range(wrappers.LAYOUT)))
    assert wrappers.laid_out(long) == wrappers.laid_out(long) and len(calls) == 3
