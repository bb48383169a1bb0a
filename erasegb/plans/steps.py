"""Further oracled queries of the learner's steps, and whole models as tables. The setting is that of the catalogue."""

from __future__ import annotations

import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.functions import draws
from erasegb.operators import bintree, boost, gain, packed, requests, store, unlearn
from erasegb.operators.boost import Params
from erasegb.plans import catalog
from erasegb.plans.catalog import BITS, LEVEL1, LEVEL2, LI, LIMIT, PARAMS, STUMP, code, leaf_sql, limit, root_gains, tree_sql, u
from erasegb.plans.lineage import checkpoint_dir
from erasegb.sources.workloads import lines, sales8_cls, slices

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


#: Columns of few values: their ties stay together in one cell, however many rows share it.
TIED = {0: ("l_quantity", 0.0, 64.0), 2: ("l_discount", 0.0, 0.128), 3: ("l_tax", 0.0, 0.128)}
_TIED = f"WITH {LI}, x AS (" + " UNION ALL ".join(f"SELECT id, {f} AS f, {code(c, a, b)} AS cell FROM li" for f, (c, a, b) in TIED.items()) + f"), {tree_sql('t', 'x', 'f', LIMIT)}"


@query(f"{_TIED}, {leaf_sql('l', 't', 'f', LIMIT)} SELECT f, lo, n FROM l WHERE n > {LIMIT}")
def bintree_heavy_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bins of one cell that hold more rows than a bin may: the width floor ends their splitting."""
    pairs = F.array(*[F.struct(F.lit(f).alias("f"), draws.cell_code(F.col(c), a, b, BITS).alias("cell")) for f, (c, a, b) in TIED.items()])
    rows, t = lines(spark, sf_dir).select("id", F.inline(pairs)), limit(spark, sf_dir)
    return bintree.leaves(bintree.build(rows, ["f"], t, BITS), ["f"], t, BITS).where(F.col("n") > t).select("f", "lo", "n")


@query(f"WITH {LEVEL1} SELECT f, round(score, 6) AS score, k AS rank, round(gap, 6) AS gap, eligible::BIGINT AS eligible FROM p1e")
def feature_gap_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    best = gain.best_per_feature(gain.neighbourhood_scores(root_gains(spark, sf_dir), ["node", "f"], PARAMS.k), ["node"])
    found = gain.ranked_features(best, ["node"], PARAMS.delta, PARAMS.relative_gap)
    return found.select("f", F.round("score", 6).alias("score"), F.col("rank").cast("long").alias("rank"), F.round("gap", 6).alias("gap"), F.col("eligible").cast("long").alias("eligible"))


#: Nodes of the second level must hold this share of the weight to be split.
HEAVY_SHARE = 0.5


@query(f"WITH {LEVEL2}, q AS (SELECT node, sum(h) AS h FROM r2 GROUP BY node) SELECT q.node::INT AS node, (q.h < {HEAVY_SHARE}e0 * (SELECT sum(h) FROM r1) OR p2.gain IS NULL) AS is_leaf FROM q LEFT JOIN p2 USING (node)")
def level_leaf_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which nodes of the second level stop: those of too little weight, or without a gain."""
    rows = sales8_cls(spark, sf_dir, BITS)
    total = boost.rounded(rows.withColumns({"run": F.lit(0), "score": F.lit(0.0)}), PARAMS, 0).agg(F.sum("h")).first()[0]
    model = boost.learn(rows, replace(PARAMS, h_min=HEAVY_SHARE * total * PARAMS.steps[1]))
    return boost.nodes_frame(spark, model).where("depth = 1").select("node", "is_leaf")


@query(f"WITH {LEVEL2} SELECT node::INT AS node, count(*) AS n, sum(g)::BIGINT AS g, sum(h)::BIGINT AS h FROM (SELECT node, id, g, h FROM r1 UNION ALL SELECT node, id, g, h FROM r2) WHERE NOT {u('del')} < 0.1 GROUP BY node")
def node_stats_after_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums of every node after its deleted rows were subtracted, before any threshold moves."""
    model, ids, _ = catalog._forgotten(spark, sf_dir)
    path = F.transform(F.sequence(F.lit(0), F.length(F.bin("leaf")) - 1), lambda d: F.floor(F.col("leaf") / F.pow(F.lit(2), d)).cast("int"))
    lost = unlearn.locate(model, ids).select("g", "h", F.explode(path).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("dn"), F.sum("g").alias("dg"), F.sum("h").alias("dh"))
    left = boost.nodes_frame(spark, model).join(F.broadcast(lost), "node", "left").na.fill(0, ["dn", "dg", "dh"])  # lines of a stump
    return left.select("node", *[(F.col(c) - F.col(f"d{c}")).alias(c) for c in ("n", "g", "h")])


@query(f"{catalog._FORGET} SELECT k.id, (2 + (cell >= (SELECT s FROM p1))::INT)::INT AS old_leaf, (2 + (cell >= (SELECT s FROM y))::INT)::INT AS new_leaf FROM k WHERE (cell >= (SELECT s FROM p1)) <> (cell >= (SELECT s FROM y))")
def moved_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Residents between the old and the new threshold, with the leaf before and after."""
    model, ids, _ = catalog._forgotten(spark, sf_dir)
    after = unlearn.unlearn(model, ids).ledger.select("id", F.col("leaf").alias("new_leaf"))
    return model.ledger.select("id", F.col("leaf").alias("old_leaf")).join(after, "id").where("old_leaf != new_leaf")


@query(f"WITH {LEVEL2} {catalog._tree_sql(1)}")
def store_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stump written to a folder and read again."""
    folder = f"{checkpoint_dir(spark)}/model-{uuid.uuid4().hex}"
    store.save(boost.learn(sales8_cls(spark, sf_dir, BITS), STUMP), folder)
    return catalog._nodes(store.load(spark, folder))


_GONE = "(SELECT r1.id, 0.3e0 * a.w AS before FROM r1 JOIN r2 ON r1.id = r2.id JOIN v a ON a.node = r2.node)"


@query(f"{catalog._LEAVES}, m AS {_GONE}, d AS (SELECT id, before AS after FROM m WHERE NOT {u('del')} < 0.1) SELECT coalesce(m.id, d.id) AS id, round(before, 9) AS before, round(after, 9) AS after FROM m FULL JOIN d ON m.id = d.id WHERE before IS DISTINCT FROM after")
def join_full_model_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows on which a model's scores before and after a deletion of the ledger's lines differ: those that have none after it."""
    model, ids, rows = catalog._forgotten(spark, sf_dir)
    score = boost.scored(rows.withColumn("run", F.lit(0)), model).select("id", F.round("score", 9).alias("before"))
    after = score.join(ids, "id", "left_anti").withColumnRenamed("before", "after")
    return score.join(after, "id", "full").where(~F.col("before").eqNullSafe(F.col("after")))


FOREST = Params(trees=10, depth=5, bits=BITS, parts=2)


def _rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The workload's rows with packed codes, stored slice by slice."""
    return packed.stored(packed.packed(rows, BITS) for rows in slices(spark, sf_dir, "sales8_cls", BITS))[0]


def _forest(spark: SparkSession, sf_dir: str, params: Params) -> boost.Model:
    return boost.learn(_rows(spark, sf_dir), params)


def _lines(spark: SparkSession, model: boost.Model) -> DataFrame:
    return boost.nodes_frame(spark, model).select("tree", "node", "depth", "is_leaf", "f", "s", "n", "g", "h", "w")


@query()
def learn_robust(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All nodes of the published size: ten robust trees of depth five on two bags."""
    return _lines(spark, _forest(spark, sf_dir, FOREST))


@query()
def learn_plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lines(spark, _forest(spark, sf_dir, Params.plain(trees=10, depth=5, bits=BITS)))


@query()
def unlearn_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nodes of the ten trees after one row in a hundred was unlearned."""
    model = _forest(spark, sf_dir, FOREST)
    return _lines(spark, unlearn.unlearn(model, requests.random_ids(model.base, 0.01)))


@query()
def predict_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of ten trees, by one broadcast join for each."""
    rows = _rows(spark, sf_dir)
    return boost.walked(rows.withColumn("run", F.lit(0)), boost.learn(rows, FOREST)).select("id", "y", "score")
