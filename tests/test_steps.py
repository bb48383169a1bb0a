"""Queries of single steps against DuckDB, the expected gain by hand, and both ways of scoring."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from erasegb import registry
from erasegb.functions import draws
from erasegb.operators import boost
from erasegb.operators.boost import Params
from erasegb.plans import theory
from erasegb.sources import workloads
from tests.compare import differences

STEPS = (
    "bintree_heavy_ties", "feature_gap_choice", "level_leaf_flags", "node_stats_after_delete", "moved_rows", "gain_after_removal", "mc_expected_gain", "store_roundtrip",
    "join_full_model_diff", "math_codes", "cross_candidates", "sample_hash", "sample_exact_n", "stratified_sample", "set_except_all", "set_intersect_all",
)


@pytest.mark.parametrize("name", STEPS)
def test_step(spark, sf_dir, name):
    found = registry.QUERIES[name](spark, sf_dir)
    assert not differences(found, registry.ORACLES[name], sf_dir)
    assert name in ("moved_rows", "cross_candidates") or found.count() > 0


def test_expected_gain_by_hand(spark):
    """Left: gradients 1 and 2, right: -1; weights 1; n = 3 and a third of the rows goes."""
    both = spark.createDataFrame([(1, 4, 2, 3.0, 2.0, 5.0, 1, -1.0, 1.0, 1.0)], "node int, s int, nl int, gl double, hl double, ql double, nr int, gr double, hr double, qr double")
    got = theory.expected_gain(both, ["node"], 1 / 3).first()
    factor = (4 - 1) / 3  # ((n - d)^2 - d) / n
    want = (5 + factor * 9) / (2 * 2) + (1 + factor * 1) / (2 * 1) - (6 + factor * 4) / (2 * 3)
    assert math.isclose(got.expected, want) and math.isclose(got.phi, 9 / 2 + 1 - 4 / 3)
    mean, second = theory.deleted_moments(F.lit(3.0), F.lit(5.0), F.lit(3.0), 1.0)
    assert spark.range(1).select(mean, second).first() == (1.0, 5 / 3)


def test_both_ways_of_scoring_agree(spark, sf_dir):
    rows = workloads.sales8_cls(spark, sf_dir).cache()
    model = boost.learn(rows, Params(trees=3, depth=3), runs=2)
    many = rows.crossJoin(spark.range(2).select(F.col("id").cast("int").alias("run")))
    a, b = ({(r.run, r.id): round(r.score, 9) for r in way(many, model).collect()} for way in (boost.compiled, boost.walked))
    assert a == b and len(set(a.values())) > 4


def test_missing_values_take_the_lowest_cell(spark):
    rows = spark.createDataFrame([(None,), (float("nan"),), (-5.0,), (0.5,), (9.0,)], "x double")
    assert [r[0] for r in rows.select(draws.cell_code(F.col("x"), 0.0, 1.0, 3)).collect()] == [0, 0, 0, 4, 7]
