"""Registered queries against DuckDB, the entry, and the request stream."""

from __future__ import annotations

import pytest

import __spark_entry__ as entry
from erasegb import registry
from erasegb.operators import boost, unlearn
from erasegb.operators.boost import Params
from erasegb.sources import workloads
from erasegb.streaming.queue import EVENTS, Forgetter
from tests.compare import differences

STEPS = ("hash_uniform", "feature_projection", "bintree_after_removal", "bintree_equality_violations", "candidate_churn", "neighbourhood_scores", "split_choice", "tree_depth2", "unlearn_stump", "expected_gain", "zeta_summary", "hellinger_summary", "deletion_cascade", "req_session", "asof_request_version")


@pytest.mark.parametrize("name", STEPS)
def test_step(spark, sf_dir, name):
    assert not differences(registry.QUERIES[name](spark, sf_dir), registry.ORACLES[name], sf_dir)


def test_registry():
    assert set(registry.ORACLES) <= set(registry.QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_scans_are_pruned(spark, sf_dir):
    """The bin-tree of three columns reads the columns of the id and of the features, and no more."""
    plan = registry.QUERIES["bintree_nodes"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    schema = plan.split("ReadSchema: struct<")[1].split(">")[0]
    assert "l_shipdate" not in schema and "l_returnflag" not in schema


def test_stream_of_requests(spark, sf_dir, tmp_path):
    rows = workloads.null_cls(spark, sf_dir)
    model = boost.learn(rows, Params(trees=1, depth=1, k=2, parts=1))
    forgetter = Forgetter(model, workloads.table(spark, sf_dir, "orders"), workloads.lines(spark, sf_dir))
    events = workloads.table(spark, sf_dir, "events").where("user_id < 3")
    events.repartition(2).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    forgetter.start(stream, str(tmp_path / "state")).awaitTermination()
    batch = workloads.table(spark, sf_dir, "events").where("event_type = 'error' and user_id < 3")
    from erasegb.operators.requests import cascade

    ids = cascade(batch, workloads.table(spark, sf_dir, "orders"), workloads.lines(spark, sf_dir)).select("id")
    assert forgetter.model.removed == ids.distinct().count() > 0 and unlearn.residue(forgetter.model, ids) == 0
    before = forgetter.log[-1]
    forgetter.apply(batch, forgetter.applied)
    assert forgetter.log[-1] == before
