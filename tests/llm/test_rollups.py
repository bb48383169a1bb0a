"""Delta rollups: replays, retries, moves between groups, odd rows."""

from __future__ import annotations

from erasegb.llm import rollups

SCHEMA = "doc_id long, text string, lang string, source string, tokens string"


def totals(rollup):
    return {(r.source, r.lang, r.tokenizer): (r.documents, r.tokens) for r in rollup.totals().collect()}


def test_batches(spark, tmp_path):
    docs = spark.createDataFrame([(1, "a b, c", "en", "s", "x"), (2, None, None, None, "x"), (3, "", "en", "s", None), (4, "w " * 50_000, "de", "s", ""), (1, "a b, c", "en", "s", "x")], SCHEMA)
    rollup = rollups.Rollup(spark, str(tmp_path / "r"))
    assert rollup.totals().count() == 0
    loaded = rollups.counts(docs)
    assert rollup.commit("one", rollups.changes(None, loaded))
    first = totals(rollup)
    assert first == {("s", "en", "words-1"): (2, 3), ("s", "en", "words-2"): (2, 4), (None, None, "words-1"): (1, 0), (None, None, "words-2"): (1, 0), ("s", "de", "words-1"): (1, 50_000), ("s", "de", "words-2"): (1, 50_000)}
    assert not rollup.commit("one", rollups.changes(None, loaded)) and totals(rollup) == first
    moved = spark.createDataFrame([(1, "a", "en", "t", "x")], SCHEMA)
    rollup.commit("two", rollups.changes(loaded.where("id = 1"), rollups.counts(moved)))
    assert totals(rollup)["t", "en", "words-1"] == (1, 1) and totals(rollup)["s", "en", "words-1"] == (1, 0)
    rollup.commit("three", rollups.changes(loaded.where("id > 1"), None))
    assert set(totals(rollup)) == {("t", "en", "words-1"), ("t", "en", "words-2")}
    rollup.commit("none", rollups.changes(None, loaded.limit(0)))
    assert len(totals(rollup)) == 2


def test_a_broken_try_is_not_seen_and_is_overwritten(spark, tmp_path):
    docs = spark.createDataFrame([(1, "a b", "en", "s", "x")], SCHEMA)
    rollup = rollups.Rollup(spark, str(tmp_path / "r"))
    lines = rollups.changes(None, rollups.counts(docs))
    rollups.deltas(lines).write.parquet(f"{rollup.folder}/deltas/one")  # no mark: the task that wrote it was lost
    assert totals(rollup) == {}
    rollup.commit("one", lines)
    assert totals(rollup)["s", "en", "words-1"] == (1, 2)


def test_compaction_keeps_totals_and_commits(spark, tmp_path):
    rollup = rollups.Rollup(spark, str(tmp_path / "r"))
    lines = lambda k: rollups.changes(None, rollups.counts(spark.createDataFrame([(k, "a b " * k, "en", "s", "x")], SCHEMA)))
    for k in range(1, 4):
        rollup.commit(f"b{k}", lines(k))
    before = totals(rollup)
    rollup.compact()
    assert totals(rollup) == before and rollup.history().select("batch").distinct().count() == 1
    assert not rollup.commit("b2", lines(2)) and totals(rollup) == before
    rollup.commit("b4", lines(4))
    rollup.compact()
    rollup.compact()
    assert totals(rollup)["s", "en", "words-1"] == (4, 20) and rollup.history().select("batch").distinct().count() == 1
