"""Learning and unlearning: pencil examples, invariants of stored sums, agreement with retraining."""

from __future__ import annotations

import itertools
import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from erasegb.functions import draws
from erasegb.operators import bintree, boost, gain, packed, unlearn
from erasegb.operators.boost import Params
from erasegb.sources import workloads

VALUES = [0.5, 1.2, 1.8, 2.5, 3.1, 5.0, 6.4, 7.7]


def tree_of(spark, values, t=2):
    df = spark.createDataFrame([(0, v) for v in values], "f int, v double").withColumn("cell", draws.cell_code(F.col("v"), 0, 8, 3))
    return bintree.build(df, ["f"], t, 3), df


def test_bin_tree_by_pencil(spark):
    nodes, _ = tree_of(spark, VALUES)
    leaves = sorted((r.lo, r.hi, r.n) for r in bintree.leaves(nodes, ["f"], 2, 3).collect())
    assert leaves == [(0, 1, 1), (1, 2, 2), (2, 4, 2), (4, 6, 1), (6, 8, 2)]
    assert sorted(r.s for r in bintree.candidates(bintree.leaves(nodes, ["f"], 2, 3), ["f"]).collect()) == [1, 2, 4, 6]
    for lost, want in (([1.2], [2, 4, 6]), ([1.2, 5.0], [2, 4])):
        _, deleted = tree_of(spark, lost)
        after = bintree.remove(nodes, deleted, ["f"], 2, 3)
        again, _ = tree_of(spark, [v for v in VALUES if v not in lost])
        assert bintree.differences(after, again, ["f"]).count() == 0 == bintree.differences(again, after, ["f"]).count()
        assert sorted(r.s for r in bintree.candidates(bintree.leaves(after, ["f"], 2, 3), ["f"]).collect()) == want


def test_removal_equals_rebuild(spark):
    draw = random.Random(0)
    rows = [(trial, draw.randrange(64) if draw.random() < 0.7 else 7, draw.random() < 0.3) for trial in range(12) for _ in range(80)]
    df = spark.createDataFrame(rows, "f int, cell int, gone boolean")
    nodes = bintree.build(df, ["f"], 6, 6)
    after, again = bintree.remove(nodes, df.where("gone"), ["f"], 6, 6), bintree.build(df.where("not gone"), ["f"], 6, 6)
    assert bintree.differences(after, again, ["f"]).count() == 0 == bintree.differences(again, after, ["f"]).count()
    kept = lambda n: {(r.f, r.depth, r.prefix) for r in n.collect()}
    assert kept(after) < kept(nodes)


def test_gains_and_neighbourhood_by_pencil(spark):
    rows = [(0, 1, 0.5, 0.0), (1, 2, 1.2, 0.0), (1, 2, 1.8, 0.0), (2, 4, 2.5, 1.0), (2, 4, 3.1, 1.0), (4, 6, 5.0, 1.0), (6, 8, 6.4, 1.0), (6, 8, 7.7, 1.0)]
    df = spark.createDataFrame(rows, "lo long, hi long, v double, y double").groupBy("lo", "hi").agg(F.count("v").alias("n"), F.sum(-F.col("y")).alias("g"), F.count("v").alias("h")).withColumn("f", F.lit(0))
    gains = gain.candidate_gains(df, ["f"])
    assert {r.s: round(r.gain, 6) for r in gains.collect()} == {1: 0.223214, 2: 0.9375, 4: 0.3375, 6: 0.1875}
    scores = {r.s_first: round(r.score, 6) for r in gain.neighbourhood_scores(gains, ["f"], 1).collect()}
    assert scores == {1: 0.580357, 2: 0.6375, 4: 0.2625}
    best = gain.best_per_feature(gain.neighbourhood_scores(gains, ["f"], 1), []).first()
    assert (best.s_first, best.s_last, best.best) == (2, 4, 2)


def test_gap_rule(spark):
    best = spark.createDataFrame([(1, f, float(s)) for f, s in enumerate([8.7, 5.0, 9.0, 4.9, 8.9])], "node int, f int, score double")
    seen = {gain.choose_feature(best, ["node"], 1.0, False, F.lit(f"feat{i}")).first()["f"] for i in range(40)}
    assert seen == {0, 2, 4}
    assert {gain.choose_feature(best, ["node"], -1.0, False, F.lit(f"feat{i}")).first()["f"] for i in range(5)} == {2}
    assert len({gain.choose_feature(best, ["node"], 50.0, False, F.lit(f"feat{i}")).first()["f"] for i in range(40)}) == 5


def test_rounding(spark):
    cases = [(1.25, 0.2, 2), (1.25, 0.3, 1), (-0.4, 0.5, 0), (-0.4, 0.7, -1), (3.0, 0.0, 3)]
    df = spark.createDataFrame(cases, "x double, u double, want int")
    assert all(r.got == r.want for r in df.withColumn("got", draws.random_round(F.col("x"), F.col("u"))).collect())


@pytest.fixture(scope="module")
def planted(spark):
    draw = random.Random(2)
    rows = []
    for i in range(1500):
        codes = [draw.randrange(64) for _ in range(3)]
        rows.append((f"r{i}", float((codes[0] > 30) != (codes[1] > 20)) if draw.random() > 0.05 else float(draw.random() < 0.5), codes))
    return spark.createDataFrame(rows, "id string, y double, codes array<int>").cache()


def check_sums(model):
    found = {(r.run, r.tree, r.node): (r.n, r.g, r.h) for r in unlearn.recounted(model).collect()}
    stored = {k: (v.n, v.g, v.h) for k, v in model.nodes.items() if v.n}
    assert stored == found
    for v in model.nodes.values():
        if not v.is_leaf:
            assert [sum(s[i] for s in v.slots) for i in range(3)] == [v.n, v.g, v.h] and v.s in v.cands


PARAMS = Params(trees=2, depth=3, bits=6, k=4, bin_share=64, delta=0.05)


def test_learn_and_unlearn(spark, planted):
    model = boost.learn(planted, PARAMS, runs=2)
    check_sums(model)
    error = lambda m: boost.scored(planted.withColumn("run", F.lit(0)), m).agg(F.avg(((F.col("score") > 0).cast("int") != F.col("y").cast("int")).cast("int"))).first()[0]
    assert error(model) < 0.3
    gone = workloads.random_deletion(planted, 0.05)
    after = unlearn.unlearn(model, gone)
    check_sums(after)
    assert unlearn.residue(after, gone) == 0 and after.removed == gone.count()
    assert abs(error(after) - error(model)) < 0.05
    twice = unlearn.unlearn(after, gone)
    assert {k: (v.n, v.g, v.s) for k, v in twice.nodes.items()} == {k: (v.n, v.g, v.s) for k, v in after.nodes.items()} and twice.removed == after.removed
    parts = unlearn.unlearn(unlearn.unlearn(model, gone.where("id < 'r5'")), gone.where("id >= 'r5'"))
    check_sums(parts)
    assert all((parts.nodes[k].n, parts.nodes[k].g) == (after.nodes[k].n, after.nodes[k].g) for k in ((0, 0, 1), (1, 1, 1)))
    assert unlearn.unlearn(model, gone.limit(0)).removed == 0


def test_everything_can_go(spark, planted):
    model = boost.learn(planted, Params(trees=1, depth=2, bits=6, k=2, parts=1))
    empty = unlearn.unlearn(model, planted.select("id"))
    assert empty.ledger.count() == 0 and all(v.n == 0 for v in empty.nodes.values())


def test_moved_rows_equal_retraining_where_structure_agrees(spark, planted):
    """Where the retrained tree picks the same features and remembered candidates, the unlearned one equals it in all sums."""
    params = Params(trees=1, depth=2, bits=6, k=6, parts=1, intervals=16, delta=-1.0, max_bin=24)
    model = boost.learn(planted, params)
    exact = 0
    for salt in range(3):
        gone = planted.where(draws.uniform(F.col("id"), f"gone{salt}") < 0.01).select("id")
        after = unlearn.unlearn(model, gone)
        check_sums(after)
        again = boost.learn(planted.join(gone, "id", "left_anti"), params)
        same = unlearn.certificate(after, again)
        if same["same_split"] == same["nodes"]:
            assert same["same_sums"] == same["nodes"]
            exact += 1
    assert exact


def test_or_retrain(spark, planted):
    model = boost.learn(planted, Params(trees=1, depth=1, bits=6, k=2, parts=1))
    assert unlearn.unlearn_or_retrain(model, planted, planted.limit(10).select("id"))[0] == "unlearned"
    assert unlearn.unlearn_or_retrain(model, planted, planted.limit(300).select("id"))[0] == "retrained"


@pytest.mark.parametrize("more", [{}, {"k": 0, "delta": -1.0}, {"binning": "equal_frequency", "bins": 16}, {"binning": "equal_width", "bins": 32}, {"binning": "every", "lam": 2.0, "gamma": 0.5}, {"relative_gap": False, "half": False, "k": 3}])
def test_the_driver_chooses_what_the_windows_choose(spark, more):
    params = replace(Params(bits=6, k=4), **more)
    draw = np.random.default_rng(4)
    lines = []
    for run, node, f in itertools.product(range(2), (4, 5, 7), range(5)):
        size = 1 if f == 4 else int(draw.integers(2, 60))
        for cell in sorted(draw.choice(64, size, replace=False).tolist()):
            n = int(draw.integers(1, 40))
            lines.append((run, node, f, cell, n, int(draw.integers(-3 * n, 3 * n)), 0 if node == 7 and f == 0 else int(draw.integers(0, 9 * n))))
    c = {k: np.array([r[i] for r in lines]) for i, k in enumerate(("run", "node", "f", "cell", "n", "g", "h"))}
    hist = spark.createDataFrame(lines, packed.HISTOGRAM).coalesce(1)
    bins = bintree.binned(hist, ["run", "node", "f"], 60, 6, params.binning, params.bins)
    windows = gain.splits(bins, ["run", "node"], params, F.lit("feat1/2")).collect()
    assert gain.chosen(c, 60, params, "feat1/2") == {(r.run, r.node): (r.f, r.s, r.cands, r.gain) for r in windows}
