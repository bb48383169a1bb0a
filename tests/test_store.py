"""A stored model is the model: same nodes, same unlearning; vacuum leaves no erased row."""

from __future__ import annotations

from erasegb.operators import boost, store, unlearn
from erasegb.operators.boost import Params


def test_round_trip(spark, tmp_path):
    rows = spark.createDataFrame([(f"r{i}", float(i % 64 > 30), [i % 64, (i * 7) % 64]) for i in range(400)], "id string, y double, codes array<int>")
    folder = str(tmp_path / "model")
    model = boost.learn(rows, Params(trees=1, depth=2, bits=6, k=2, parts=1, bin_share=32))
    store.save(model, folder)
    again = store.load(spark, folder)
    assert again.nodes == model.nodes and again.params == model.params and again.ledger.count() == 400
    gone = rows.limit(20).select("id")
    after = unlearn.unlearn(again, gone)
    assert after.nodes == unlearn.unlearn(model, gone).nodes
    store.save(after, folder)
    assert len(store.versions(spark, folder)) == 2 and store.vacuum(spark, folder) == 1
    assert unlearn.residue(store.load(spark, folder), gone) == 0
