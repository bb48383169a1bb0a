"""Findings of round 03: each test fails on the code before it."""

from __future__ import annotations

import inspect
import random
from dataclasses import replace

import pytest

from erasegb.operators import boost, packed, unlearn
from erasegb.operators.boost import Params
from erasegb.plans import experiments

TINY = replace(experiments.ONE, depth=1, bin_share=16)


def jobs(monkeypatch, spark, name):
    """What a registered experiment asks for: workload, params, ratio, replicas and intervals of each measurement."""
    asked = []
    monkeypatch.setattr(experiments, "packed_split", lambda spark, sf_dir, workload, bits=8: (spark.range(1), None, "squared" if workload.endswith("_reg") else "logistic"))
    monkeypatch.setattr(experiments, "learned", lambda train, params, runs: (None, 0.0), raising=False)
    monkeypatch.setattr(experiments, "_drop_sides", lambda spark, side: None, raising=False)
    monkeypatch.setattr(experiments, "forget", lambda spark, sides, workload, params, ratio, runs, beta, before=None, how=None: asked.append((workload, params, ratio, runs, beta, how)) or [("M", "error", 0.0)])
    rows = experiments.QUERIES[name](spark, "nowhere").collect()
    assert len(rows) == len(asked)
    return asked, [r.setting for r in rows]


def planted(spark, n=400, features=3, bits=6):
    draw = random.Random(7)
    rows = [(f"r{i}", 0.0, [draw.randrange(1 << bits) for _ in range(features)]) for i in range(n)]
    return spark.createDataFrame([(a, float((c[0] > 1 << bits - 1) != (draw.random() < 0.1)), c) for a, _, c in rows], "id string, y double, codes array<int>")


def test_many_trees_run_the_published_job(spark, monkeypatch):
    asked, _ = jobs(monkeypatch, spark, "exp_multi")
    assert {(w, ratio) for w, _, ratio, *_ in asked} == {(w, ratio) for w in experiments.FIVE for ratio in (0.001, 0.01)} and len(asked) == 10
    assert all((p.trees, p.depth, p.parts, p.lam, p.intervals, runs, beta) == (10, 5, 2, 0.0, 16, 100, 50) for _, p, _, runs, beta, _ in asked)
    assert {p.bits for w, p, *_ in asked if w == "text5000_cls"} == {4}


def test_replicas_in_groups_give_the_nodes_of_all_at_once(spark, monkeypatch):
    """Histograms and deletions of a few replicas at a time: the same nodes."""
    df, params = planted(spark), Params(trees=2, depth=3, bits=6, k=2, bin_share=32)
    whole = boost.learn(df, params, 5)
    after = unlearn.unlearn(whole, df.limit(40).select("id"))
    monkeypatch.setattr(packed, "CELLS", 2 * 2 * 3 * 64)
    monkeypatch.setattr(unlearn, "LEDGER_LINES", 40)
    monkeypatch.setattr(unlearn, "TOGETHER", 1)
    assert [len(g) for g in packed.replica_groups(5, 2, 3, 64)] == [2, 2, 1] and len(packed.replica_groups(5, 4, 3, 64)) == 5
    assert boost.learn(df, params, 5).nodes == whole.nodes
    assert unlearn.unlearn(whole, df.limit(40).select("id")).nodes == after.nodes


@pytest.mark.parametrize("workloads", ["null_cls", ("null_cls", "part_reg")])
def test_a_setting_learns_once_for_all_ratios(spark, sf_dir, monkeypatch, workloads):
    learn, models = boost.learn, []
    monkeypatch.setattr(boost, "learn", lambda *a: models.append(a) or learn(*a))
    found = experiments.sweep("x", workloads, {"a": replace(TINY, trees=1)}, (0.0, 0.05), 2, 5)(spark, sf_dir).collect()
    n = 1 if isinstance(workloads, str) else 2
    assert len(models) == 5 * n and len(found) == 46 * n and {r.setting for r in found} == {"a ratio=0.0", "a ratio=0.05"}
    assert all(0 <= r.value <= 1 for r in found if r.measure == "h2")


def test_deletion_rates_cover_both_sides_of_the_limit(spark, monkeypatch):
    asked, settings = jobs(monkeypatch, spark, "exp_delete_rate")
    assert [ratio for _, _, ratio, *_ in asked] == [0.001, 0.01, 0.05, 0.1, 0.2, 0.4] and len(set(settings)) == 6
    assert all((w, p.trees, p.depth, p.parts, runs, beta) == ("sales8_cls", 10, 5, 2, 100, 50) for w, p, _, runs, beta, _ in asked)


def test_quantisation_takes_every_width_on_both_losses(spark, monkeypatch):
    """The second derivative is rounded by the logistic loss alone, so the squared loss is half of the job."""
    asked, settings = jobs(monkeypatch, spark, "exp_ablate_quant")
    assert {(w, p.intervals) for w, p, *_ in asked} == {(w, x) for w in ("sales8_cls", "sales8_reg") for x in (None, 32, 16, 8, 4)} and len(asked) == 10 and len(set(settings)) == 5
    assert all((p.trees, p.depth, p.parts, ratio, runs, beta) == (10, 5, 2, 0.01, 100, 50) for _, p, ratio, runs, beta, _ in asked)


def test_times_by_default_take_five_workloads_and_ten_trees():
    named = inspect.signature(experiments.exp_time).parameters
    assert (named["workloads"].default, named["ratios"].default, named["trees"].default, named["depth"].default) == (experiments.FIVE, (0.001, 0.01), 10, 5)


def test_times_stand_beside_both_retrained_boosters(spark, sf_dir):
    found = {(r.workload, r.kind, r.measure): r.value for r in experiments.exp_time(spark, sf_dir, ("text5000_cls", "null_cls"), (0.05,), 1, 1).collect()}
    for kind in ("plain", "library"):
        speed = [found[w, kind, "retrain_seconds"] / found[w, "robust", "remove_seconds"] for w in ("text5000_cls", "null_cls")]
        assert abs((speed[0] * speed[1]) ** 0.5 - found["all", kind, "speed_up_geomean"]) < 1e-9 and min(speed) > 0
    assert len(found) == 14


def test_the_library_sees_the_codes_that_were_packed(spark):
    for bits in (6, 12):
        df = planted(spark, 50, bits=bits)
        again = packed.unpacked(packed.packed(df, bits), bits)
        assert sorted(again.collect()) == sorted(df.collect())


def test_structure_stands_beside_its_base_and_both_kinds_of_deletion(spark, monkeypatch):
    asked, settings = jobs(monkeypatch, spark, "exp_ablate_structure")
    kinds = {s.split()[0]: (p.k, p.delta, how) for s, (_, p, _, _, _, how) in zip(settings, asked, strict=True)}
    whole = experiments.WHOLE
    assert {k: v[:2] for k, v in kinds.items()} == {"base": (whole.k, whole.delta), "k=0": (0, whole.delta), "delta=-1": (whole.k, -1.0), "collapse_small": (whole.k, whole.delta), "correlated": (whole.k, whole.delta)}
    assert kinds["collapse_small"][2].collapse_small and kinds["correlated"][2].along == experiments.PRICE
    assert all((p.trees, p.depth, p.parts, ratio, runs, beta) == (10, 5, 2, 0.01, 100, 50) for _, p, ratio, runs, beta, _ in asked)


def test_correlated_deletions_take_the_greatest_cells(spark):
    for bits in (6, 12):
        df = planted(spark, 300, bits=bits)
        cells = {r.id: r.codes[1] for r in df.collect()}
        gone = {r.id for r in experiments.Deletion(along=1).ids(packed.packed(df, bits), 0.1, bits).collect()}
        assert 0 < len(gone) <= 30 and min(cells[k] for k in gone) > max(v for k, v in cells.items() if k not in gone)


def test_nodes_that_became_too_small_are_leaves(spark):
    df = planted(spark)
    model = boost.learn(df, Params(trees=1, depth=3, bits=6, parts=1, k=2, bin_share=32, h_min=8.0), 2)
    gone = df.where("codes[0] > 40").select("id")
    kept, less = unlearn.unlearn(model, gone), unlearn.unlearn(model, gone, collapse_small=True)
    step = model.params.steps[1]
    small = lambda m: [k for k, v in m.nodes.items() if not v.is_leaf and v.h * step < 8.0]
    assert small(kept) and not small(less) and less.nodes.keys() < kept.nodes.keys()
    assert all((v.n, v.g, v.h) == (kept.nodes[k].n, kept.nodes[k].g, kept.nodes[k].h) for k, v in less.nodes.items())
    held = {(r.run, r.tree, r.node): (r.n, r.g, r.h) for r in unlearn.recounted(less).collect()}
    assert held == {k: (v.n, v.g, v.h) for k, v in less.nodes.items() if v.n}
