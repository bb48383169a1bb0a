"""Line dedup against a plain version over dictionaries, and worked cases."""

from __future__ import annotations

import random
import re
import time

import pytest
from pyspark.sql import functions as F

from erasegb.llm import linededup
from erasegb.llm.common import lookup, maybe_in

SCHEMA = "doc_id long, text string, lang string, key string, gone string"


def longest(a, b):
    """Length of the longest increasing run by dynamic programming."""
    best = [1] * len(b)
    for i in range(len(b)):
        best[i] += max([best[j] for j in range(i) if b[j] < b[i]], default=0)
    return max(best, default=0)


def test_increasing():
    draw = random.Random(2)
    for _ in range(100):
        b = draw.sample(range(30), draw.randint(0, 12))
        run = linededup.increasing(list(enumerate(b)))
        assert len(run) == longest(None, b) and run == sorted(run) and [y for _, y in run] == sorted(y for _, y in run)


def test_patience():
    assert linededup.patience([1, 2, 3, 4], [1, 2, 3, 4]) == [0, 1, 2, 3]
    assert linededup.patience([9, 2, 3, 8, 5], [7, 2, 3, 6, 6, 5]) == [1, 2, 4]
    assert linededup.patience([1, 1, 5, 1], [5, 1]) == [2, 3]
    assert linededup.patience([], [1]) == [] == linededup.patience([1], [])
    draw = random.Random(8)
    for _ in range(200):
        a, b = ([draw.randint(0, 9) for _ in range(draw.randint(0, 14))] for _ in range(2))
        found = linededup.patience(a, b)
        rest = iter(b)
        assert found == sorted(set(found)) and all(any(a[i] == y for y in rest) for i in found)


def words_of(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def repeated_windows(rows, size):
    """{id: places of words that stand in a run of ``size`` words which an earlier document holds too}: all pairs, no units."""
    earlier, out = set(), {}
    for k, t in sorted(rows, key=lambda r: r[0]):
        words = words_of(t)
        windows = [tuple(words[i : i + size]) for i in range(len(words) - size + 1)]
        out[k] = {i + j for i, w in enumerate(windows) if w in earlier for j in range(size)}
        earlier.update(windows)
    return out


def lost(before, after):
    """Whether ``after`` can be had by leaving words out of ``before``, and how many are left out."""
    rest = iter(words_of(before))
    assert all(w in rest for w in words_of(after))
    return len(words_of(before)) - len(words_of(after))


@pytest.mark.parametrize("odd", [False, True])
def test_against_all_windows_of_words(spark, sf_dir, odd):
    draw = random.Random(6)
    if odd:
        lines = [" ".join(f"w{draw.randrange(5000)}" for _ in range(draw.choice([2, 6, 15, 30, 60]))) for _ in range(40)]
        rows = [(i, "\n".join([*draw.sample(lines, draw.randint(0, 8)), " ".join(f"own{i}x{j}" for j in range(draw.randint(0, 40)))])) for i in range(60)]
        rows += [(60, None), (61, ""), (62, "\n\n"), (63, "long " * 60_000), (64, "x\n" + "long " * 60_000), (65, " ".join(f"u{i}" for i in range(40_000)))]
        docs = spark.createDataFrame([(k, t, "en", "clash", "clash") for k, t in rows], SCHEMA)
    else:
        docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
        rows = [(r.doc_id, r.text) for r in docs.collect()]
    found = {r.doc_id: r.text for r in linededup.without_repeats(docs).collect()}
    # Nothing goes but words of runs that an earlier document holds, and nothing that is not repeated at all.
    sure, long = repeated_windows(rows, linededup.LEAST_BLOCK), repeated_windows(rows, 50)
    gone = 0
    for k, t in rows:
        n = lost(t, found[k])
        gone += n
        assert n <= len(sure[k]), k
        if not n:
            assert found[k] == t
    # Of the words in runs of 50 that an earlier document holds, those at the ends of a run alone may stay.
    assert gone > 0 and gone >= 0.9 * sum(map(len, long.values()))
    left = [(k, found[k] if long[k] else None) for k, _ in rows]
    for k, t in left:
        if t and k < 60:
            texts = [(j, u) for j, u in rows if j < k] + [(k, t)]
            assert not repeated_windows(texts, 50)[k], k


def test_fragments_that_no_pair_shares_as_a_block_stay(spark):
    lines = [f"short line number {i} that ten other documents hold among filler" for i in range(10)]
    rows = [(i, "\n".join([" ".join(f"a{i}x{j}" for j in range(30)), lines[i], " ".join(f"b{i}x{j}" for j in range(30))])) for i in range(10)]
    rows.append((10, "\n".join(lines)))
    docs = spark.createDataFrame([(*r, None, None, None) for r in rows], SCHEMA)
    assert sorted((r.doc_id, r.text) for r in linededup.without_repeats(docs).collect()) == rows


def test_a_block_of_two_later_documents_whose_lines_have_other_holders(spark):
    lines = [f"line {i} of a block that two later documents share as a whole, in {i} words" for i in range(6)]
    rows = [(i, f"only {i}\n{lines[i]}") for i in range(6)] + [(6, "six\n" + "\n".join(lines)), (7, "\n".join(lines) + "\nseven")]
    docs = spark.createDataFrame([(*r, None, None, None) for r in rows], SCHEMA)
    assert {r.doc_id: r.text for r in linededup.without_repeats(docs).collect()} == dict(rows[:7]) | {7: "seven"}


def test_passages_inside_lines_moved_and_repeated(spark):
    passage = " ".join(f"p{i}" for i in range(55))
    other = " ".join(f"q{i}" for i in range(55))
    noise = lambda k: " ".join(f"n{k}x{i}" for i in range(25))
    rows = [(0, f"{noise(0)} {passage} {noise(1)}\n{other}"), (1, f"{noise(2)} {other} {noise(3)} {passage} {noise(4)}"), (2, f"{noise(5)} {passage} {noise(6)} {passage}")]
    docs = spark.createDataFrame([(*r, None, None, None) for r in rows], SCHEMA)
    found = {r.doc_id: words_of(r.text) for r in linededup.without_repeats(docs).collect()}
    assert found[0] == words_of(rows[0][1])
    for k, n in ((1, 3), (2, 2)):
        own = [w for w in words_of(rows[k][1]) if w[0] == "n"]
        assert [w for w in found[k] if w[0] == "n"] == own and len(found[k]) - len(own) <= 30
    assert linededup.without("a b\n\nc d", list(range(int(linededup.units(["a b\n\nc d"])[0][0])))) == ""


def test_common_blocks():
    ten = lambda n: [10] * n
    assert linededup.common_blocks([1, 2, 3, 9], [7, 1, 2, 3], ten(4)) == [0, 1, 2]
    assert linededup.common_blocks([1, 2, 3], [1, 2, 8, 3], ten(3)) == []
    assert linededup.common_blocks([1, 2, 3, 4, 5, 6], [4, 5, 6, 1, 2, 3], ten(6)) == [0, 1, 2, 3, 4, 5]
    assert linededup.common_blocks([1, 2, 3, 0, 1, 2, 3], [1, 2, 3], ten(7)) == [0, 1, 2, 4, 5, 6]


def test_heavy_and_hot_partners_are_looked_up_alike(spark):
    rows = spark.range(3_000).selectExpr("if(id % 3 = 0, 1, if(id % 3 = 1, 2, id)) AS k", "id")
    values = spark.createDataFrame([(1, 1000, [1] * 50), (2, 1000, [2]), *[(i, 1, [i]) for i in range(2, 3_000, 3) if i > 2]], "k long, n long, v array<int>")
    plain = sorted(map(str, rows.join(values, "k", "left").select("k", "id", "v").collect()))
    for heavy in (0, 10, 100):
        assert sorted(map(str, lookup(rows, values, "k", "n", 3_000, F.size("v"), heavy).select("k", "id", "v").collect())) == plain


def test_repeated_rows_and_empty_table(spark):
    text = "\n".join(f"line {i} of some ten words that nobody else would write" for i in range(8))
    docs = spark.createDataFrame([(1, text, "en", None, None), (1, text, "en", None, None), (2, "mine alone\n" + text, None, None, None)], SCHEMA)
    assert sorted((r.doc_id, r.text) for r in linededup.without_repeats(docs).collect()) == [(1, text), (1, text), (2, "mine alone")]
    assert linededup.without_repeats(docs.limit(0)).count() == 0


def test_query(spark, sf_dir):
    assert linededup.op9_patience_line_dedup(spark, sf_dir).count() == spark.read.parquet(f"{sf_dir}/documents.parquet").count()


def test_a_worker_takes_up_texts_in_bounded_slices():
    """No call sees more than a slice of a batch, every row is seen once and in order, and a row beyond the bound goes alone."""
    import pyarrow as pa

    from erasegb.llm import common

    texts = ["é" * 300, None, "", "b" * 5000, *["c" * 400] * 9, "d"]
    batch = pa.RecordBatch.from_pydict({"id": list(range(len(texts))), "text": texts})
    found = list(common.parts(iter([batch, batch.slice(0, 0)]), 1, most=1000))
    assert [i for b in found for i in b.column(0).to_pylist()] == list(range(len(texts)))
    assert all(b.num_rows == 1 or sum(len((t or "").encode()) for t in b.column(1).to_pylist()) <= 1000 for b in found) and 5 < len(found) < 9
    lists = pa.RecordBatch.from_pydict({"x": pa.array([[1] * 100, None, [2] * 30], pa.list_(pa.int64()))})
    assert [b.num_rows for b in common.parts(iter([lists]), 0, most=800)] == [2, 1]


def test_a_filter_misses_no_key_and_tells_most_others(spark):
    rows = spark.range(20_000).selectExpr("struct(if(id = 7, null, id) id, cast(id % 5 as int) row) key", "id")
    keys = rows.where("id % 10 = 7").select("key")
    found = {r.id for r in maybe_in(rows, keys, "key", 2_000).where("__maybe").collect()}
    assert found >= set(range(7, 20_000, 10)) and len(found) < 4_000
    assert maybe_in(rows, keys.limit(0), "key", 0).where("__maybe").count() == 0


def test_only_texts_that_lose_something_are_shuffled(spark):
    draw = random.Random(5)
    text = lambda: " ".join(f"w{draw.randrange(10**9)}" for _ in range(4_000))
    texts = [text() for _ in range(80)]
    docs = spark.createDataFrame([*enumerate(texts), (80, texts[3])], "doc_id long, text string").repartition(4).localCheckpoint()

    def written() -> int:
        time.sleep(1)  # the totals follow the tasks
        found = spark.sparkContext._jsc.sc().statusStore().executorList(True)
        return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))

    before = written()
    found = {r.doc_id: r.text for r in linededup.without_repeats(docs).collect()}
    assert found.pop(80) == "" and found == dict(enumerate(texts))
    # What every text cannot do without is some 13 bytes for each of its hashes.
    assert written() - before < 0.6 * sum(map(len, texts))
