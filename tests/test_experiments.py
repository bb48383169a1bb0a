"""Experiments in their smallest setting: what they report, and in which direction."""

from __future__ import annotations

from dataclasses import replace

from erasegb.plans import experiments


def table(rows):
    return {(r.setting, r.kind, r.measure): r.value for r in rows.collect()}


def test_lost_gain_follows_the_share_that_is_deleted(spark, sf_dir):
    found = table(experiments.exp_delta_gain(spark, sf_dir, ratios=(0.05, 0.1), draws=10))
    for ratio in (0.05, 0.1):
        measured, expected, slope = (found[f"ratio={ratio}", k, "lost_share"] for k in ("measured", "expected", "slope"))
        assert abs(expected - slope) < 0.005 and abs(measured - expected) < 0.05


def test_distances_stand_beside_a_noise_floor(spark, sf_dir):
    found = experiments.forget(spark, sf_dir, "sales8_cls", replace(experiments.ONE, depth=1), 0.01, 3, 5)
    held = {(k, m): v for k, m, v in found}
    assert all(0 <= held[k, "h2"] <= 1 and held[k, "h2_sd"] >= 0 for k in ("M", "M_d", experiments.FLOOR)) and all((k, "error_sd") in held for k in ("M", "M_d", "M_r"))


def test_times(spark, sf_dir):
    found = table(experiments.exp_time(spark, sf_dir, ("sales8_reg",), (0.01,), 1, 1))
    assert abs(found["ratio=0.01", "plain", "speed_up"] - found["", "plain", "speed_up_geomean"]) < 1e-9 and found["ratio=0.01", "robust", "remove_seconds"] > 0
