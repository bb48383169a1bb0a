"""Runs the headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import json
import os
import time
from dataclasses import replace

os.environ.setdefault("PYSPARK_SUBMIT_ARGS", "--conf spark.ui.showConsoleProgress=false pyspark-shell")

from pyspark.sql import SparkSession  # noqa: E402

from erasegb import registry  # noqa: E402
from erasegb.operators import baselines, boost, requests, unlearn  # noqa: E402
from erasegb.operators.boost import Params  # noqa: E402
from erasegb.plans.experiments import split  # noqa: E402

QUERIES = ("bintree_nodes", "bintree_after_removal", "node_histogram", "split_choice", "tree_depth2", "unlearn_stump", "expected_gain", "hellinger_summary", "deletion_cascade", "join_features")


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    conf = {"spark.sql.shuffle.partitions": cpus, "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC"}
    spark = SparkSession.builder.master(f"local[{cpus}]").appName("bench").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}

    def timed(name: str, work):
        began = time.perf_counter()
        out = work()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    for name in QUERIES:
        timed(name, lambda name=name: registry.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save())
    train, _, loss = split(spark, sf_dir, "sales8_reg")
    params = Params(loss=loss, trees=2, depth=3, parts=2)
    ids = requests.random_ids(train, 0.01)
    model = timed("robust_train", lambda: boost.learn(train, params))
    timed("robust_remove_1pct", lambda: unlearn.unlearn(model, ids))
    timed("robust_retrain", lambda: baselines.retrained(train, ids, params))
    timed("plain_retrain", lambda: baselines.retrained(train, ids, replace(Params.plain(), loss=loss, trees=2, depth=3)))
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
