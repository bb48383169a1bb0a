"""Rows made slice by slice: the same rows and models as at one go, and no slice's shuffles outlast it."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from erasegb.operators import boost, packed
from erasegb.operators.boost import Params
from erasegb.plans import experiments, steps
from erasegb.sources import workloads


def _codes(rows):
    return sorted((r.id, r.y, tuple(r.codes)) for r in rows.collect())


@pytest.mark.parametrize("workload", sorted(workloads.JOINED))
def test_slices_hold_every_row_once(spark, sf_dir, monkeypatch, workload):
    whole = _codes(workloads.WORKLOADS[workload][0](spark, sf_dir))
    monkeypatch.setattr(workloads, "SLICE_LINES", 2500)
    parts = [_codes(part) for part in workloads.slices(spark, sf_dir, workload)]
    assert len(parts) == 3 and all(parts) and sorted(x for part in parts for x in part) == whole
    monkeypatch.setattr(workloads, "SLICES", 2)
    assert len(list(workloads.slices(spark, sf_dir, workload))) == 2


def test_a_slice_is_written_before_the_next_is_made(spark):
    """What was stored of earlier slices is there when the next one is asked for."""
    seen = []

    def frames():
        for i in range(3):
            seen.append(None if not i else i)
            yield spark.range(10).select((F.col("id") + 10 * i).alias("id"), (F.col("id") % 2 == 0).alias("even"))

    rows, _ = packed.stored(frames(), "even")
    assert seen == [None, 1, 2] and sorted(r.id for r in rows.collect()) == list(range(30)) and rows.where("even").count() == 15


def test_learning_from_slices_gives_the_nodes_of_the_whole(spark, sf_dir, monkeypatch):
    params = Params(trees=2, depth=2, bits=steps.BITS, parts=2)
    whole = boost.learn(workloads.sales8_cls(spark, sf_dir, steps.BITS), params)
    monkeypatch.setattr(workloads, "SLICE_LINES", 2500)
    assert steps._forest(spark, sf_dir, params).nodes == whole.nodes


def test_experiments_store_slices_and_no_test_ids(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(workloads, "SLICE_LINES", 2500)
    train, test, _ = experiments.packed_split(spark, sf_dir, "sales8_cls")
    rows = workloads.sales8_cls(spark, sf_dir)
    share = workloads.is_train(workloads.WORKLOADS["sales8_cls"][2])
    held = lambda df: sorted((r.y, bytes(r.codes)) for r in df.select("y", "codes").collect())
    assert test.columns == ["y", "codes"] and held(test) == held(packed.packed(rows.where(~share), 8))
    assert sorted(r.id for r in train.collect()) == sorted(r.id for r in rows.where(share).collect())


def test_flags_take_their_cells_without_arithmetic(spark, sf_dir):
    """Codes as of 0 and 1, the lowest cell for null, and a constant for each in the plan."""
    df = spark.createDataFrame([("a", 1.0, True), ("b", 0.0, False), ("c", 0.0, None)], "id string, y double, flag boolean")
    for low, high in ((0, 2), (-1, 1), (0.5, 2)):
        for bits in (1, 4, 8):
            feature = (workloads.Feature("flag", low, high),)
            assert _codes(workloads.encode(df, feature, bits)) == _codes(workloads.encode(df.withColumn("flag", F.col("flag").cast("double")), feature, bits))
    plan = workloads.sales54_cls(spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    assert "then 128 else 0 end" in plan.lower()
