"""Near-duplicates by similarity of five-word shingles against all pairs."""

from __future__ import annotations

import random

from erasegb.llm import simhash


def shingles(text, n=5):
    words = (text or "").lower().split()
    return {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if len(words) >= n else {tuple(words)} - {()}


def plainly(rows):
    """Least id of each component by comparing all pairs."""
    sets = {k: shingles(t) for k, t in rows}
    root = {k: k for k in sets}

    def top(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and 10 * both >= 8 * (len(sets[a]) + len(sets[b]) - both):
                root[max(top(a), top(b))] = min(top(a), top(b))
    return {k: top(k) for k in sets}


def test_every_pair_of_similarity_four_fifths_is_linked(spark):
    draw = random.Random(3)
    rows = [(0, ""), (1, None), (2, "two words"), (3, "Two  words")]
    for _ in range(40):
        base = [f"w{draw.randrange(4_000)}" for _ in range(draw.choice([120, 400, 800]))]
        for _ in range(3):
            copy = list(base)
            for at in draw.sample(range(len(copy)), draw.choice([1, 2, 3, 6])):
                copy[at] = f"z{draw.randrange(10**9)}"
            rows.append((len(rows), " ".join(copy)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = plainly(rows)
    found = {r.doc_id: r.component_id for r in simhash.similar_groups(docs).collect()}
    assert found == want and 20 < len(set(want.values())) < len(rows) - 20
    assert sorted(r.doc_id for r in simhash.representatives(docs).collect()) == sorted(set(want.values()))
    narrow = {r.doc_id: r.component_id for r in simhash.near_duplicates(docs).collect()}
    assert len(set(narrow.values())) > len(set(want.values()))
    assert simhash.similar_groups(docs.limit(0)).count() == 0


def test_crowded_places_stay_linear(spark):
    base = [f"w{i}" for i in range(300)]
    rows = [(k, " ".join([*base[: k % 290], f"z{k}", *base[k % 290 + 1 :]])) for k in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.component_id for r in simhash.similar_groups(docs).collect()} == {0}


def test_crowded_places_lose_no_link(spark):
    """Pairs of alike texts among many that share a passage: no crowd of a common hash hides them, in any way of search."""
    draw = random.Random(5)
    passage = [f"common{i}" for i in range(60)]
    rows = []
    for k in range(110):
        own = [f"w{draw.randrange(10**6)}" for _ in range(20 if k % 2 else 8)]
        rows.append((len(rows), " ".join(passage + own)))
        if k % 5 == 0:
            rows.append((len(rows), " ".join(passage + own[:-1])))
    # Texts of little else than the passage repeated: their sets differ in few words, and one chain of them is alike.
    rows += [(len(rows) + i, " ".join(["lead", *passage, *passage[: 3 + 6 * i]])) for i in range(8)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = plainly(rows)
    for rounds in (0, 1):
        assert {r.doc_id: r.component_id for r in simhash.similar_groups(docs, rounds=rounds).collect()} == want
    assert 1 < len(set(want.values()))


def test_repeats_in_a_text_do_not_part_equal_sets(spark):
    base = [f"w{i}" for i in range(80)]
    rows = [(0, " ".join(base)), (1, " ".join(base + base[:6] * 40)), (2, " ".join(base[:70]))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in simhash.similar_groups(docs).collect()} == plainly(rows)


def test_of_repeated_rows_one_stays(spark):
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(1, text), (1, text), (1, "another text of the same id"), (2, text), (None, "no id"), (None, "no id"), (3, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = sorted(((r.doc_id, r.text) for r in simhash.representatives(docs).collect()), key=str)
    assert found == sorted([(1, text), (1, "another text of the same id"), (None, "no id"), (3, None)], key=str)
