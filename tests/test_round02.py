"""Findings of round 02: each test fails on the code before it."""

from __future__ import annotations

import random

from dataclasses import replace

from pyspark.sql import functions as F

from erasegb import registry
from erasegb.operators import boost, packed
from erasegb.operators.boost import Params
from erasegb.plans import catalog, experiments, metrics
from tests.compare import differences


def test_quantiles_come_from_the_places_that_hold_them(spark):
    """Exact as percentile, with ties, one value alone, and one version empty; values elsewhere are not ordered."""
    draw = random.Random(4)
    rows = [(0, draw.random() * 3, draw.random() < 0.5) for _ in range(301)] + [(1, 2.5, True)] * 40 + [(1, 2.75, False)] * 3 + [(2, 1.25, False)]
    df = spark.createDataFrame(rows, "f int, v double, kept boolean").withColumn("place", F.floor(F.col("v") * 8))
    shares = [k / 16 for k in range(1, 16)]
    counted = df.groupBy("f", "place").agg(F.count(F.lit(1)).alias("n0"), F.count_if("kept").alias("n1"))
    found = {(r.later, r.f, round(r.s, 9)) for r in catalog._exact_quantiles(lambda: df, counted, shares).collect()}
    want = set()
    for later, part in ((0, df), (1, df.where("kept"))):
        want |= {(later, r.f, round(x, 9)) for r in part.groupBy("f").agg(F.percentile("v", F.lit(shares)).alias("q")).collect() for x in r.q}
    assert found == want and {f for later, f, _ in want if later} == {0, 1}


def test_packed_rows_learn_score_and_measure_alike(spark):
    """Rows of packed codes give the nodes, scores and distances of plain ones; learning leaves its rows alone on disk."""
    draw = random.Random(5)
    rows = [(f"r{i}", float(draw.random() < 0.5), [draw.randrange(64) for _ in range(3)]) for i in range(600)]
    plain = spark.createDataFrame([(a, float((c[0] > 30) == (y > 0.5)), c) for a, y, c in rows], "id string, y double, codes array<int>")
    bytes_, folder = packed.stored(packed.packed(plain, 6))
    params = Params(trees=2, depth=2, bits=6, k=2, bin_share=32)
    models = {kind: boost.learn(bytes_, replace(params, seed=i), 2) for i, kind in enumerate(("M", "M_r", "M_d", "M_r2"))}
    assert boost.learn(plain, params, 2).nodes == models["M"].nodes
    assert {p.rsplit("/", 2)[1] for p in models["M"].base.inputFiles()} == {folder.rsplit("/", 1)[1]}
    many = plain.crossJoin(spark.range(2).select(F.col("id").cast("int").alias("run")))
    preds = None
    for kind, model in models.items():
        part = boost.compiled(many, model).select(F.lit(kind).alias("kind"), "run", "id", "y", "score")
        preds = part if preds is None else preds.unionByName(part)
    want = {}
    for r in metrics.summary(metrics.error_rate(preds, ["kind", "run"]), "value", ["kind"]).collect():
        want |= {(r.kind, "error"): r.mean, (r.kind, "error_sd"): r.sd}
    for kind in ("M", "M_d", "M_r2"):
        want |= dict(zip(((kind, "h2"), (kind, "h2_sd")), metrics.hellinger(preds, "M_r", kind, 5).agg(F.avg("h2"), F.stddev_samp("h2")).first(), strict=True))
    found = {(k, m): v for k, m, v in experiments.measured(bytes_, models, "logistic", 5)}
    assert found.keys() == want.keys() and all(abs(found[k] - want[k]) < 1e-9 for k in want)


def test_split_gain_table_reads_lines(spark, sf_dir):
    df = registry.QUERIES["split_gain_table"](spark, sf_dir)
    assert "lineitem" in df.inputFiles()[0] and not differences(df, registry.ORACLES["split_gain_table"], sf_dir)


def test_speedup_geomean_reads_lines(spark, sf_dir):
    df = registry.QUERIES["speedup_geomean"](spark, sf_dir)
    assert "lineitem" in df.inputFiles()[0] and not differences(df, registry.ORACLES["speedup_geomean"], sf_dir)


def test_a_deletion_of_nothing_leaves_the_rows(spark, sf_dir):
    sides = experiments.packed_split(spark, sf_dir, "null_cls")
    n = sides[0].count()
    found = experiments.forget(spark, sides, "null_cls", Params(trees=1, depth=1, parts=1, k=2), 0.0, 1, 5)
    assert sides[0].count() == n > 0 and ("M_d", "h2", 0.0) in [(k, m, round(v, 9)) for k, m, v in found]


def test_a_tree_stores_codes_once_for_all_replicas(spark):
    """Side by side stand the rows of every replica's bag, with the numbers that the ledger has, also of a later tree."""
    draw = random.Random(6)
    rows = [(f"r{i}", float(draw.random() < 0.5), [draw.randrange(64) for _ in range(3)]) for i in range(400)]
    df = spark.createDataFrame(rows, "id string, y double, codes array<int>")
    for params in (Params(trees=2, depth=2, bits=6, k=2, bin_share=32), Params(loss="squared", trees=2, depth=1, bits=6, k=2, intervals=None, bagging="sample"), Params(trees=1, depth=1, bits=6, parts=1, k=2)):
        model = boost.learn(df, params, 3)
        for tree in range(params.trees):
            before = replace(model, nodes={k: v for k, v in model.nodes.items() if k[1] < tree})
            wide = boost.side_by_side(model.base, before, tree).collect()
            want = [(r.run, bytes(r.codes), r.g, r.h) for r in boost.learned_from(boost.replicated(model.base, 3), model, tree).collect()]
            found = [(k, bytes(r.codes), r[f"g{k}"], r[f"h{k}"]) for r in wide for k in range(3) if r[f"g{k}"] is not None]
            assert sorted(found) == sorted(want) and len(want) / 3 <= len(wide) <= len(rows)


def test_dimensions_are_broadcast_up_to_a_bound(spark, sf_dir, monkeypatch):
    """Only orders are joined by a shuffle of the lines, whatever the session's own threshold; beyond the bound all are, with the same rows."""
    from erasegb.sources import workloads

    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found = []
        for bound in (workloads.DIMENSION_VALUES, 0):
            monkeypatch.setattr(workloads, "DIMENSION_VALUES", bound)
            df = workloads.sales8_reg(spark, sf_dir)
            found.append((df._jdf.queryExecution().optimizedPlan().toString().count("strategy=broadcast"), sorted(df.collect())))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert (found[0][0], found[1][0]) == (2, 0) and found[0][1] == found[1][1] and found[0][1]
