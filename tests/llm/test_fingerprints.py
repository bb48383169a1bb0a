"""Byte-level BPE, piecewise fingerprints and SimHash against plain versions."""

from __future__ import annotations

import base64
import hashlib
import random

import numpy as np
import pytest
from erasegb import _tokenizer_assets
import tiktoken
import xxhash

from erasegb.llm import bpe, ctph, simhash

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fp string"
ODD = [
    (3, None, None, None, None, "x"), (1, "", "en", "s", 0, "x"), (2, "  \n\t ", "en", "s", 5, "x"), (2, "  \n\t ", "en", "s", 5, "x"),
    (5, "One two three four five six.", "en", "s", 1, None), (6, "one TWO three four five six.", "en", "s", 1, None), (7, "é漢字 <|endoftext|> don't  stop", None, "s", 1, "x"),
    (8, "ab" * 40_000, "en", "s", 1, "x"), (9, "word " * 30_000, "en", "s", 1, "x"), (4, "lonely", "en", None, 1, "x"),
]


def own_encoding():
    with open(bpe.vocabulary_path(), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def tokens_plainly(rows):
    own = own_encoding()
    for r in rows:
        text = r["text"] or ""
        ids = np.array(own.encode_ordinary(text), "<u4").tobytes()
        yield r["doc_id"], len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(text.encode()).hexdigest()


@pytest.mark.parametrize("odd", [True, False])
def test_bpe(spark, sf_dir, odd):
    docs = spark.createDataFrame(ODD, SCHEMA) if odd else spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = bpe.encode_table(docs) if odd else bpe.op3_segment_tree_bpe(spark, sf_dir)
    assert sorted(map(tuple, found.collect())) == sorted(tokens_plainly(docs.collect()))


def test_bpe_round_trip_and_empty(spark):
    docs = spark.createDataFrame(ODD, SCHEMA)
    back = bpe.decode_table(bpe.encode_table(docs, with_ids=True)).collect()
    assert sorted((r.doc_id, r.text) for r in back) == sorted((r[0], r[1] or "") for r in ODD)
    assert bpe.encode_table(docs.limit(0)).count() == 0


def links_plainly(rows):
    def fp(text):
        data = (text or "").encode().lower().split()
        grams = [b" ".join(data[i : i + 3]) for i in range(len(data) - 2)] if len(data) >= 3 else [b" ".join(data)] if data else []
        hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    marks = [(r[0], fp(r[1])) for r in rows]
    top = list(range(len(marks)))

    def root(i):
        while top[i] != i:
            i = top[i]
        return i

    for i in range(len(marks)):
        for j in range(i):
            if (marks[i][1] ^ marks[j][1]).bit_count() <= 3:
                top[root(i)] = root(j)
    least = {}
    for i, (key, _) in enumerate(marks):
        least[root(i)] = min(least.get(root(i), key), key)
    return sorted((key, f"{mark:016x}", least[root(i)]) for i, (key, mark) in enumerate(marks))


def test_simhash(spark, sf_dir):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    assert sorted(map(tuple, simhash.op7_ball_simhash(spark, sf_dir).collect())) == links_plainly(rows)
    docs = spark.createDataFrame(ODD, SCHEMA)
    found = [(r.doc_id, f"{r.fp & (1 << 64) - 1:016x}", r.component_id) for r in simhash.near_duplicates(docs).collect()]
    assert sorted(found) == links_plainly(ODD)
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


@pytest.mark.parametrize("small", [2, 24])
def test_every_link_of_dense_clusters(spark, monkeypatch, small):
    """Clusters around centres, so that meeting places hold many fingerprints; small ones go by hubs."""
    monkeypatch.setattr(simhash, "SMALL", small)
    draw = random.Random(7)
    marks = set()
    for _ in range(6):
        centre = draw.getrandbits(64)
        marks |= {centre ^ sum(1 << b for b in draw.sample(range(64) if draw.random() < 0.6 else range(22), draw.randint(0, 5))) for _ in range(60)}
    marks = sorted(m - (1 << 64) if m >> 63 else m for m in marks)
    tied = simhash.components(simhash.ties(spark.createDataFrame([(m,) for m in marks], "fp long"))).collect()
    root = {m: m for m in marks} | {r.a: r.b for r in tied}
    top = {m: m for m in marks}

    def find(m):
        while top[m] != m:
            m = top[m]
        return m

    for i, a in enumerate(marks):
        for b in marks[:i]:
            if ((a ^ b) & (1 << 64) - 1).bit_count() <= 3:
                x, y = find(a), find(b)
                top[max(x, y)] = min(x, y)
    assert root == {m: find(m) for m in marks}


def test_piecewise(spark, sf_dir):
    for docs in (spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.createDataFrame(ODD, SCHEMA), spark.createDataFrame(ODD[:1], SCHEMA)):
        rows = sorted(((r.doc_id, r.text or "") for r in docs.collect()))
        want = []
        for i, (key, text) in enumerate(rows):
            after = rows[(i + 1) % len(rows)][1]
            edited = text[: len(text) - len(text) // 2] + after[: len(text) // 2]
            marks = [ctph.fingerprint(x.encode()) for x in (text, edited, after)]
            want.append((key, len(text), hashlib.sha256(edited.encode()).hexdigest(), marks[0], marks[1], ctph.likeness(marks[0], marks[1]), ctph.likeness(marks[0], marks[2])))
        assert sorted(map(tuple, ctph.compare_with_next(docs).collect())) == sorted(want)
    assert ctph.compare_with_next(docs.limit(0)).count() == 0


def test_piecewise_by_bytes():
    """Array passes against a byte-by-byte rendering of the same definitions."""
    draw = random.Random(3)
    for n in (1, 5, 7, 300, 5_000):
        data = bytes(draw.choice(b"abcdef \n") for _ in range(n))
        size, _, _ = ctph.fingerprint(data).split(":")
        ends = []
        for i in range(n):
            h = sum(data[i - k] * pow(0x01000193, k, 1 << 32) for k in range(7) if i >= k) % (1 << 32)
            h ^= h >> 15
            h = h * 0x85EBCA6B % (1 << 32)
            h ^= h >> 13
            if h % int(size) == int(size) - 1:
                ends.append(i + 1)
        ends = ends[: ctph.LONGEST - 1]
        cuts = sorted({0, *ends, n})
        letters = ""
        for a, b in zip(cuts, cuts[1:], strict=False):
            h = sum((x + 1) * pow(ctph._P, k, 1 << 64) for k, x in enumerate(data[a:b])) % (1 << 64)
            h ^= h >> 33
            letters += ctph.ALPHABET[h * 0xFF51AFD7ED558CCD % (1 << 64) >> 58]
        assert ctph.fingerprint(data).split(":")[1] == letters


def test_likeness_orders_edits():
    draw = random.Random(5)
    text = " ".join(str(draw.random()) for _ in range(400))
    other = " ".join(str(draw.random()) for _ in range(400))
    mark = ctph.fingerprint(text.encode())
    near = [ctph.likeness(mark, ctph.fingerprint(x.encode())) for x in (text, text[:3000] + "!" + text[3000:], text[: len(text) // 2] + other[: len(text) // 2], other)]
    assert near[0] == 1 > near[1] > 0.9 > near[2] > 0.3 > near[3] == 0


def test_common_length():
    draw = random.Random(1)
    for _ in range(200):
        a, b = ("".join(draw.choice("abcd") for _ in range(draw.randint(0, 12))) for _ in range(2))
        grid = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                grid[i + 1][j + 1] = grid[i][j] + 1 if x == y else max(grid[i][j + 1], grid[i + 1][j])
        assert ctph.common_length(a, b) == grid[-1][-1]
