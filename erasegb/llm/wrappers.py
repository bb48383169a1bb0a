"""Operator 1: main text of web pages by union-free wrappers inferred for each host.

A page becomes a stream of tokens: opening and closing tags of block elements (with the mark of what their class, id or role
says) and texts with their path; implied end tags are added, so streams nest. Texts that ``LITERAL`` tenths of a host's
different pages hold, ``TEMPLATE_PAGES`` or more, are tokens of the template; the others are slots. Tandem repeats fold into groups:
``(<p> # </p>)+``. Streams that fold alike are one shape; a host's shapes, commonest first, are aligned one by one with its
wrapper: what only one side has becomes an optional group, folded groups stay repeated. There is no union: alternatives
stand one after the other as optional groups.

Each page is matched with its host's wrapper, and its texts go by the slot they match, told apart by place even where paths are
equal. Template texts are never content, inside an article or not. A slot is not content inside navigation, headers and
footers, asides, forms, scripts, or elements whose marks say menu, advert, sidebar or reader comment; a mark that says notice
counts only where the slot was not seen to vary. On a page with an article (``article`` or ``main`` elements, the role main) the rest of
it is content. On others a slot with one text on all of its ``TEMPLATE_PAGES`` different pages or more is template too, and the
content is the part of the page's tree to which most of the remaining text leads: from the root down to the container that
holds ``HEAVIER`` tenths of its parent's, until none does.

What is gathered by host is aggregated by each task before it moves: counts of text hashes, and shapes with statistics of their
slots, dealt by the hash of the shape, so a host with a third of all pages is split. Wrappers join their pages by host: by
broadcast where their size is measured to be below ``BROADCAST`` characters, else by a shuffle that AQE may split.

Defined results: a null or empty page, and one of template texts alone, gives an empty text; a page whose url is null, or not
one, has no host and is its own wrapper, and of its texts those in no element are not content; unclosed and stray tags are taken as browsers do in kind; repeated rows repeat; extra columns
are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator
from difflib import SequenceMatcher
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.llm.common import cut, table

TEMPLATE_PAGES, LITERAL, HEAVIER, BROADCAST = 5, 8, 6, 32_000_000
#: Streams whose layout a worker keeps, and most tokens of one; attributes whose marks it keeps, and most characters of them.
LAYOUTS, LAYOUT, ATTRIBUTES, ATTRIBUTE = 512, 500, 2_000, 200
#: Elements of HTML by their kind.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe svg math".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tr", "td", "th", "tbody"}, "tbody": {"tr", "td", "th", "thead", "tbody"}, "tfoot": {"tr", "td", "th", "tbody"}}
OUTSIDE = frozenset("head nav footer aside form button select input dialog menu noscript script style iframe svg".split())
#: Words of classes, ids and roles that mark what is not the article's text.
MARKS = frozenset("ad ads advert adverts advertisement banner sponsor sponsored promo promotion nav navbar navigation menu breadcrumb breadcrumbs sidebar aside footer header masthead comment comments reply replies disqus respond cookie cookies consent notice notices alert gdpr newsletter subscribe signup share sharing social related recommended popup modal overlay widget toolbar pagination pager search contentinfo complementary".split())
#: Those of them that also mark what an article itself says.
WEAK = frozenset("notice notices alert".split())
CONTENT = frozenset("article main".split())

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</?([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*)(?:>|\Z)|</?([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)|[^<]+|<", re.S)
MARKED = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)


def mark_of(attributes: str) -> str:
    """The marks among the words of class, id and role, or the content roles."""
    if "=" not in attributes:
        return ""
    return _known_mark(attributes) if len(attributes) <= ATTRIBUTE else _mark(attributes)


def _mark(attributes: str) -> str:
    words = {w for m in MARKED.finditer(attributes) for w in re.split(r"[^a-z]+", (m[2] or m[3] or m[4] or "").lower())}
    return " ".join(sorted(words & (MARKS | CONTENT)))


_known_mark = lru_cache(ATTRIBUTES)(_mark)


def blocks(page: str) -> Iterator[tuple[str, str | None]]:
    """Tokens of a page: (tag token, None), or ("#path", text) for the text of a block with its white space folded."""
    stack: list[tuple[str, str]] = []  # (name, label), block elements only
    pieces: list[str] = []

    def flush() -> Iterator[tuple[str, str | None]]:
        text = " ".join(entities.unescape("".join(pieces)).split())
        pieces.clear()
        if text:
            yield "#" + "/".join(label for _, label in stack), text

    def close(depth: int) -> Iterator[tuple[str, str | None]]:
        while len(stack) > depth:
            yield "/" + stack.pop()[1], None

    at, end = 0, len(page)
    while at < end:
        m = TOKEN.match(page, at)
        token, at = m[0], m.end()
        name, attributes = (m[1], m[2]) if m[1] else (m[3], m[4])  # the latter with a quote that never closes
        if name is None:
            if token[:2] not in ("<!", "<?"):
                pieces.append(token)
            continue
        name = name.lower()
        if token[1] == "/":
            if name in INLINE:
                if name == "br":
                    pieces.append(" ")
                continue
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None)
            yield from flush()
            if depth is not None:
                yield from close(depth)
            continue
        if name in RAW and not attributes.endswith("/"):
            stop = re.compile(rf"</{name}\s*>", re.I).search(page, at)
            at = stop.end() if stop else end
            if name not in ("svg", "math"):
                yield from flush()
            continue
        if name in INLINE and not (name not in VOID and mark_of(attributes)):
            if name in ("br", "img", "wbr"):
                pieces.append(" " * (name == "br"))
            continue
        if name in VOID:
            yield from flush()
            continue
        yield from flush()
        if name in CLOSES_P:
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == "p"), None)
            if depth is not None:
                yield from close(depth)
        elif name in SIBLINGS and stack and stack[-1][0] in SIBLINGS[name]:
            yield from close(len(stack) - 1)
        mark = mark_of(attributes)
        stack.append((name, name + "." + mark if mark else name))
        yield stack[-1][1], None
    yield from flush()
    yield from close(0)


def _once(items: list, laid: list, period: int) -> tuple[list, list]:
    """Items with tandem repeats of one period as groups, and what each group holds: the contents of its occurrences."""
    i, folded, held = 0, [], []
    while i < len(items):
        unit = items[i : i + period]
        j = i + period
        while len(unit) == period and items[j : j + period] == unit:
            j += period
        if j > i + period and _balanced(unit):
            if period == 1 and isinstance(unit[0], list):
                folded.append(unit[0])
                held.append([occurrence for x in laid[i:j] for occurrence in x])
            else:
                folded.append(["+", unit])
                held.append([laid[k : k + period] for k in range(i, j, period)])
            i = j
        else:
            folded.append(items[i])
            held.append(laid[i])
            i += 1
    return folded, held


def folded(tokens: list) -> tuple[list, list]:
    """Items of a stream, as fold() has them, and for each what it holds: None for a token, the occurrences of a group."""
    items, laid = list(tokens), [None] * len(tokens)
    while True:
        known: dict[str, int] = {}
        ids = np.array([known.setdefault(x if isinstance(x, str) else json.dumps(x), len(known)) for x in items], int)
        order = np.argsort(ids, kind="stable")
        periods = np.unique(np.diff(order)[np.diff(ids[order]) == 0])
        for period in periods[2 * periods <= len(items)].tolist():
            equal = np.concatenate([[0], np.cumsum(ids[:-period] == ids[period:])])
            if (equal[period:] - equal[:-period] == period).any():
                before = len(items)
                items, laid = _once(items, laid, period)
                if len(items) < before:
                    break
        else:
            return items, laid


def fold(tokens: list) -> list:
    """Items of a stream: tokens, and ["+", items] for what repeats at once; shorter periods fold first.

    Periods are sought among the distances of equal items.
    """
    return folded(tokens)[0]


def _balanced(unit: list) -> bool:
    depth = 0
    for x in unit:
        if isinstance(x, str) and x[0] not in "#=":
            depth += -1 if x[0] == "/" else 1
            if depth < 0:
                return False
    return depth == 0


def _key(item) -> str:
    """What two items must share to align: groups align by what they hold, whether or not they are known to repeat or to be optional."""
    return json.dumps(_bare(item))


def _bare(item):
    if isinstance(item, str):
        return item
    held = [_bare(x) for x in item[1]]
    return held[0] if len(held) == 1 else held


def _unit(items: list, at: int) -> int:
    """End of the element or text that begins at ``at``."""
    if not isinstance(items[at], str) or items[at][0] in "#=/":
        return at + 1
    depth, i = 0, at
    while i < len(items):
        if isinstance(items[i], str) and items[i][0] not in "#=":
            depth += -1 if items[i][0] == "/" else 1
        i += 1
        if not depth:
            break
    return i


def _units(items: list) -> Iterator[tuple[int, int]]:
    """Places from where to where each item of grouped() goes."""
    i = 0
    while i < len(items):
        j = _unit(items, i)
        alone = j > i + 1 and all(not isinstance(x, str) or x[0] in "#=" for x in items[i + 1 : j - 1])
        yield i, j if alone else i + 1
        i = j if alone else i + 1


def grouped(items: list) -> list:
    """Elements that stand alone, folded or not, become comparable: each complete leaf element is one group."""
    return [["1", items[i:j]] if j > i + 1 else items[i] for i, j in _units(items)]


def align(wrapper: list, sample: list) -> list:
    """The wrapper generalised by a sample: matched items merge, unmatched runs of either side become optional groups."""
    a, b = [_key(x) for x in wrapper], [_key(x) for x in sample]
    out: list = []
    for op, i1, i2, j1, j2 in SequenceMatcher(None, a, b, autojunk=False).get_opcodes():
        if op == "equal":
            for x, y in zip(wrapper[i1:i2], sample[j1:j2], strict=True):
                out.append(_merged(x, y))
        else:
            for items in (wrapper[i1:i2], sample[j1:j2]):
                for x in items:
                    out.append(["*" if not isinstance(x, str) and x[0] in "+*" else "?", x[1] if not isinstance(x, str) else [x]])
    return out


def _merged(x, y):
    kinds = {k[0] if not isinstance(k, str) else "1" for k in (x, y)}
    inner = x if isinstance(x, str) else x[1]
    if kinds == {"1"}:
        return x
    many, none = kinds & {"+", "*"}, kinds & {"?", "*"}
    return ["*" if many and none else "+" if many else "?", [inner] if isinstance(inner, str) else inner]


def is_outside(path: str, varies: bool = False) -> bool:
    """Whether a path leads out of the article's text; a weak mark does not where the text is known to vary."""
    marks = MARKS - WEAK if varies else MARKS
    for label in path.split("/"):
        name, _, mark = label.partition(".")
        if name in OUTSIDE or mark and set(mark.split()) & marks and name not in ("body", "html", "article", "main"):
            return True
        if name == "header" and not is_article(path.split("/header")[0]):
            return True
    return False


def is_article(path: str) -> bool:
    return any(label.split(".")[0] in CONTENT or set(label.partition(".")[2].split()) & CONTENT for label in path.split("/"))


def stream(page: str | None) -> list[tuple[str, str | None]]:
    return list(blocks(page)) if page else []


def laid_out(tokens: list[tuple[str, str | None]]) -> tuple[list, list[int]]:
    """The shape of a stream, and by which of its leaves each text of the stream is read; neither must be changed."""
    names = tuple(t for t, _ in tokens)
    return _known_layout(names) if len(names) <= LAYOUT else _layout(names)


def _layout(names: tuple[str, ...]) -> tuple[list, list[int]]:
    items, laid = folded(list(names))
    shape = grouped(items)
    found: list[int] = []

    def read(items: list, laid: list, leaf: int) -> int:
        """The leaf after the items."""
        for x, held in zip(items, laid, strict=True):
            if isinstance(x, str):
                if x[0] in "#=":
                    found.append(leaf)
                    leaf += 1
            else:
                for occurrence in held:
                    after = read(x[1], occurrence, leaf)
                leaf = after
        return leaf

    read(shape, [[laid[i:j]] if j > i + 1 else laid[i] for i, j in _units(items)], 0)
    return shape, found


#: Pages of a host seldom differ in more than how often something repeats, so a worker meets the same streams again.
_known_layout = lru_cache(LAYOUTS)(_layout)


def shape_of(tokens: list[tuple[str, str | None]]) -> list:
    return laid_out(tokens)[0]


def paths_of(items) -> Iterator[str]:
    for x in items:
        if isinstance(x, str):
            if x[0] == "#":
                yield x[1:]
        else:
            yield from paths_of(x[1])


def host_name(url_col: str) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(F.col(url_col).cast("string"), F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))


def mark(text: str) -> int:
    return xxhash.xxh64_intdigest(text) >> 1


def with_literals(tokens: list[tuple[str, str | None]], literals: frozenset) -> list[tuple[str, str | None]]:
    """The stream with the template's texts as tokens of their own."""
    if not literals:
        return tokens
    return [(f"={m}", text) if text is not None and (m := mark(text)) in literals else (t, text) for t, text in tokens]


def leaves_of(items: list) -> Iterator[str]:
    """The text tokens of items in order, of slots and of the template."""
    for x in items:
        if isinstance(x, str):
            if x[0] in "#=":
                yield x
        else:
            yield from leaves_of(x[1])


def matched(shape: list, wrapper: list) -> list[int]:
    """The leaf of the wrapper that each leaf of a shape matches, -1 for none."""
    starts = np.concatenate([[0], np.cumsum([sum(1 for _ in leaves_of([x])) for x in wrapper])]).astype(int)
    a, b = [_key(x) for x in shape], [_key(x) for x in wrapper]
    at: dict[int, int] = {}
    for i, j, n in SequenceMatcher(None, a, b, autojunk=False).get_matching_blocks():
        at.update((i + k, j + k) for k in range(n))
    out: list[int] = []
    for i, x in enumerate(shape):
        n = sum(1 for _ in leaves_of([x]))
        out += range(starts[at[i]], starts[at[i]] + n) if i in at else [-1] * n
    return out


def joined_slots(old: list | None, new: list) -> list:
    """Statistics of a slot: [least text hash, greatest, least page hashes (no more than tell that pages are enough)]."""
    if old is None:
        return new
    return [min(old[0], new[0]), max(old[1], new[1]), sorted({*old[2], *new[2]})[:TEMPLATE_PAGES]]


def infer(shapes: list[tuple[str, int, dict]]) -> dict:
    """The wrapper of a host, and its slots by leaf, from (shape, pages, slots by leaf)."""
    shapes = sorted(shapes, key=lambda s: (-s[1], s[0]))
    wrapper: list = []
    for shape, _, _ in shapes:
        sample = json.loads(shape)
        wrapper = align(wrapper, sample) if wrapper else sample
    slots: dict[str, list] = {}
    for shape, _, held in shapes:
        for leaf, to in enumerate(matched(json.loads(shape), wrapper)):
            if to >= 0 and str(leaf) in held:
                slots[str(to)] = joined_slots(slots.get(str(to)), held[str(leaf)])
    return {"items": wrapper, "slots": slots, "pages": sum(n for _, n, _ in shapes)}


def judged(shape: list, wrapper: dict | None) -> list[str]:
    """What each leaf of a page's shape is by its host's wrapper: "article", "text" (may be content where no article is) or ""."""
    to = matched(shape, wrapper["items"]) if wrapper else []
    out = []
    for leaf, token in enumerate(leaves_of(shape)):
        slot = wrapper["slots"].get(str(to[leaf])) if wrapper else None
        enough = slot is not None and len(slot[2]) >= TEMPLATE_PAGES
        varies = enough and slot[0] != slot[1]
        path = token[1:]
        if token[0] == "=" or is_outside(path, varies):
            out.append("")
        elif is_article(path):
            out.append("article")
        else:
            out.append("" if enough and not varies or wrapper is None and not path else "text")
    return out


def main_text(tokens: list[tuple[str, str | None]], kinds: list[str]) -> str:
    """The content of a stream whose texts are judged."""
    texts = [text for _, text in tokens if text is not None]
    if "article" in kinds:
        return "\n".join(t for t, k in zip(texts, kinds, strict=True) if k == "article")
    parent, leaf_element = {-1: -1}, {-1: False}
    weight: dict[int, int] = {}
    homes: list[int] = []
    here, k = -1, 0
    for at, (token, text) in enumerate(tokens):
        if text is not None:
            homes.append(here)
            up = here
            while kinds[k] == "text":
                weight[up] = weight.get(up, 0) + len(text)
                if up == -1:
                    break
                up = parent[up]
            k += 1
        elif token[0] == "/":
            here = parent[here]
        else:
            leaf_element[here] = False
            parent[at], leaf_element[at] = here, True
            here = at
    inside = -1
    while True:
        below = [e for e, p in parent.items() if e != -1 and p == inside and not leaf_element[e] and 10 * weight.get(e, 0) >= HEAVIER * weight.get(inside, 0) > 0]
        if not below:
            break
        inside = max(below, key=lambda e: (weight[e], -e))

    def within(e: int) -> bool:
        while e not in (inside, -1):
            e = parent[e]
        return e == inside

    return "\n".join(t for t, kind, home in zip(texts, kinds, homes, strict=True) if kind == "text" and within(home))


def literals(pages: DataFrame, url_col: str, html_col: str) -> DataFrame:
    """host and literals (hashes of the template's texts) of every host that has any."""

    def marks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [[mark(text) for _, text in stream(page) if text is not None] for page in batch.column(1).to_pylist()]
            whole = pa.array([mark(",".join(map(str, f))) for f in found], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), whole, pa.array([list(set(f)) for f in found], pa.list_(pa.int64()))], names=["host", "page", "texts"])

    held = pages.select(host_name(url_col).alias("host"), html_col).where("host != ''").mapInArrow(marks, "host string, page long, texts array<long>")
    held = cut(held.dropDuplicates(["host", "page"]))
    sizes = held.groupBy("host").agg(F.count(F.lit(1)).alias("pages")).where(F.col("pages") >= TEMPLATE_PAGES)
    counts = held.select("host", F.explode("texts").alias("text")).groupBy("host", "text").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= TEMPLATE_PAGES)
    often = counts.join(sizes, "host").where(10 * F.col("n") >= LITERAL * F.col("pages"))
    return often.groupBy("host").agg(F.sort_array(F.collect_list("text")).alias("literals"))


def with_host(pages: DataFrame, learned: DataFrame, size: int) -> DataFrame:
    return pages.join(F.broadcast(learned) if size <= BROADCAST else learned, "host", "left")


def wrappers(pages: DataFrame, learned: DataFrame, size: int, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """host and wrapper (JSON of what infer() finds) of every host; pages without one are left out."""

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[str, str], list] = {}

        def sent() -> pa.RecordBatch:
            rows = [(h, s, n, json.dumps(t)) for (h, s), (n, t) in held.items()]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.string(), pa.string(), pa.int64(), pa.string()))], names=["host", "shape", "n", "slots"])

        for batch in batches:
            for host, page, known in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                tokens = with_literals(stream(page), frozenset(known or ()))
                shape, leaves = laid_out(tokens)
                entry = held.setdefault((host, json.dumps(shape, separators=(",", ":"))), [0, {}])
                entry[0] += 1
                texts = [(t[0], text) for t, text in tokens if text is not None]
                own = mark("\n".join(text for _, text in texts))
                for leaf, (kind, text) in zip(leaves, texts, strict=True):
                    if kind == "#":
                        m = mark(text)
                        entry[1][str(leaf)] = joined_slots(entry[1].get(str(leaf)), [m, m, [own]])
                if len(held) >= 20_000:
                    yield sent()
        if held:
            yield sent()

    def pooled(part) -> list[tuple[str, int, dict]]:
        out: dict[str, list] = {}
        for shape, n, slots in zip(part["shape"].to_pylist(), part["n"].to_pylist(), part["slots"].to_pylist(), strict=True):
            entry = out.setdefault(shape, [0, {}])
            entry[0] += n
            for leaf, new in json.loads(slots).items():
                entry[1][leaf] = joined_slots(entry[1].get(leaf), new)
        return [(s, n, t) for s, (n, t) in out.items()]

    def partial(key, part):
        found = infer(pooled(part))
        return pa.table({"host": [key[0].as_py()], "shape": [json.dumps(found["items"], separators=(",", ":"))], "n": [found["pages"]], "slots": [json.dumps(found["slots"])]})

    def whole(key, part):
        return pa.table({"host": [key[0].as_py()], "wrapper": [json.dumps(infer(pooled(part)), separators=(",", ":"))]})

    rows = with_host(pages.select(host_name(url_col).alias("host"), html_col).where("host != ''"), learned, size)
    shapes = rows.select("host", html_col, "literals").mapInArrow(gather, "host string, shape string, n long, slots string")
    # As many parts of a host as the shuffle has: a host with a third of all pages is inferred by all tasks, then from one partial wrapper each.
    parts = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    salted = shapes.withColumn("salt", F.pmod(F.xxhash64("shape"), F.lit(parts)))
    partials = salted.groupBy("host", "salt").applyInArrow(partial, "host string, shape string, n long, slots string")
    return partials.groupBy("host").applyInArrow(whole, "host string, wrapper string")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """id, url, text of every row."""
    template = cut(literals(pages, url_col, html_col))
    size = template.agg(F.sum(F.length("host") + 8 * F.size("literals"))).first()[0] or 0
    learned = cut(wrappers(pages, template, size, url_col, html_col)).join(template, "host", "left")
    size += learned.agg(F.sum(F.length("host") + F.length("wrapper"))).first()[0] or 0
    rows = pages.select(F.col(id_col), F.col(url_col), F.col(html_col), host_name(url_col).alias("host"))
    joined = with_host(rows, learned, size).select(id_col, url_col, html_col, "wrapper", "literals")
    kinds = {f.name: f.dataType.simpleString() for f in pages.schema}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple[str | None, str], list[str]] = {}
        read: dict[str, dict] = {}
        for batch in batches:
            texts = []
            for page, wrapper, template in zip(*(batch.column(k).to_pylist() for k in (2, 3, 4)), strict=True):
                tokens = with_literals(stream(page), frozenset(template or ()))
                shape, leaves = laid_out(tokens)
                key = (wrapper, json.dumps(shape))
                if key not in known:
                    if len(known) > 5_000:
                        known.clear()
                        read.clear()
                    if wrapper is not None and wrapper not in read:
                        read[wrapper] = json.loads(wrapper)
                    known[key] = judged(shape, read[wrapper] if wrapper is not None else None)
                texts.append(main_text(tokens, [known[key][leaf] for leaf in leaves]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=[id_col, url_col, "text"])

    return joined.mapInArrow(run, f"`{id_col}` {kinds[id_col]}, `{url_col}` {kinds[url_col]}, text string")


def op1_wrapper_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))
