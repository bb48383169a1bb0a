"""Rows with null ids keep their place in the mix."""

from __future__ import annotations

from erasegb.llm import mixing


def test_null_ids_stay(spark):
    docs = spark.range(2_000).selectExpr("if(id % 3 = 0, null, id) AS doc_id", "concat(repeat('w ', cast(1 + id * 7919 % 97 AS int)), 'x', id) AS text", "concat('s', id % 3) AS source")
    mixed = mixing.mix(docs)
    taken = mixed.groupBy("source").agg({"taken": "sum", "target": "max"}).collect()
    assert mixed.count() == 2_000 and mixed.where("doc_id is null").count() == 667
    assert len(taken) == 3 and all(abs(r["sum(taken)"] - r["max(target)"]) < 99 for r in taken)
    assert mixing.sampled(docs).where("doc_id is null").count() > 0
    one = lambda d: sorted((r.text, r.taken) for r in mixing.mix(d).collect())
    assert one(docs) == one(docs.repartition(5))


def test_clashing_columns_survive(spark):
    docs = spark.range(300).selectExpr("id AS doc_id", "concat(repeat('w ', cast(id % 9 AS int)), 'x') AS text", "concat('s', id % 3) AS source", "concat('given ', id) AS size", "id AS target")
    mixed = mixing.mix(docs)
    assert {"size", "size_given", "target", "target_given", "taken"} <= set(mixed.columns) and mixed.where("size_given = concat('given ', doc_id) and target_given = doc_id").count() == 300
    copies = mixing.sampled(docs)
    assert copies.columns == docs.columns and copies.where("size != concat('given ', doc_id) or target != doc_id").count() == 0


def test_strata_of_many_rows_are_cut_finer(spark, monkeypatch):
    docs = spark.range(2_000).selectExpr("id AS doc_id", "concat(repeat('w ', cast(1 + id * 7919 % 97 AS int)), 'x') AS text", "concat('s', id % 3) AS source")
    monkeypatch.setattr(mixing, "BUCKET_ROWS", 10)
    taken = mixing.mix(docs).groupBy("source").agg({"taken": "sum", "target": "max"}).collect()
    assert len(taken) == 3 and all(abs(r["sum(taken)"] - r["max(target)"]) < 99 for r in taken)
