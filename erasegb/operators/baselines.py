"""Baselines: retraining, library trees, sharded retraining, and two single trees that delete by cached candidate counts.

Both trees sample candidates at random, keep the counts left of each, and on deletion subtract and compare again; where
another candidate takes the lead, the node's sub-tree is grown anew from its remaining rows. They differ in what is sampled:

* ``random_upper``: above ``top`` levels one random feature and threshold, never compared again; below, the best of ``tries``
  thresholds of every feature. Exact in distribution.
* ``robust_split``: at all levels the best of one random threshold of every feature; a node whose lead cannot be overturned by
  ``budget`` deletions is robust and is not compared again. (Alternatives are grown when they take the lead, not stored.)

Candidates and counts live on the driver, bounded by nodes, features and tries; rows stay in Spark.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml import classification, regression
from pyspark.ml.functions import array_to_vector
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.functions.draws import uniform
from erasegb.operators import boost, gain, packed
from erasegb.plans.lineage import cut


@dataclass
class Split:
    """A node: its counts, its candidates [f, s, n left, positives left], the one in use (None: leaf), and whether it is fixed."""

    depth: int
    n: int
    p: int
    cands: list[list[int]]
    used: int | None = None
    fixed: bool = False

    def gain(self, c: list[int]) -> float:
        _, _, n, p = c
        if not 0 < n < self.n:
            return -1.0
        return p * p / n + (self.p - p) ** 2 / (self.n - n) - self.p * self.p / self.n

    def best(self) -> int | None:
        gains = [self.gain(c) for c in self.cands]
        return max(range(len(gains)), key=lambda i: (gains[i], -i)) if gains and max(gains) > 0 else None

    def is_robust(self, budget: int) -> bool:
        """No ``budget`` deletions can raise the second gain above the first: each moves a gain by less than 2."""
        gains = sorted((self.gain(c) for c in self.cands), reverse=True)
        return len(gains) < 2 or gains[0] - gains[1] > 4 * budget


class CandidateTree:
    def __init__(self, kind: str = "random_upper", depth: int = 5, top: int = 2, tries: int = 8, budget: int = 1, seed: int = 0):
        self.kind, self.depth, self.top, self.tries, self.budget, self.seed = kind, depth, top, tries, budget, seed
        self.nodes: dict[int, Split] = {}
        self.rows: DataFrame | None = None  # id, y, codes, node

    def learn(self, df: DataFrame) -> CandidateTree:
        self.rows = self._grown(df.select("id", F.col("y").cast("long").alias("y"), "codes", F.lit(1).alias("node")), [1])
        return self

    def _grown(self, rows: DataFrame, roots: list[int]) -> DataFrame:
        """Grows the sub-trees of ``roots`` from the rows that stand there; the other rows stay."""
        frontier = list(roots)
        while frontier:
            here = rows.where(F.col("node").isin(frontier)).select("node", "codes", (-F.col("y")).alias("g"), F.lit(1).cast("long").alias("h"))
            lines = boost.histogram(here, ["node"]).withColumn("lo", F.col("cell"))
            gains = gain.candidate_gains(lines, ["node", "f"])
            draw = lambda *c: uniform(F.concat_ws("/", *c), f"{self.kind}{self.seed}")
            upper = (F.length(F.bin("node")) - 1 < self.top) & F.lit(self.kind == "random_upper")
            each = F.row_number().over(W.partitionBy("node", "f").orderBy(draw("node", "f", "s")))
            among = F.row_number().over(W.partitionBy("node").orderBy(draw("node", "f"), draw("node", "f", "s")))
            kept = gains.withColumns({"each": each, "among": among}).where(F.when(upper, F.col("among") == 1).otherwise(F.col("each") <= (self.tries if self.kind == "random_upper" else 1)))
            found: dict[int, list] = {}
            for r in kept.select("node", "f", "s", "nl", (-F.col("gl")).alias("pl")).orderBy("node", "f", "s").collect():
                found.setdefault(r.node, []).append([r.f, r.s, r.nl, r.pl])
            following = []
            for r in here.groupBy("node").agg(F.count(F.lit(1)).alias("n"), (-F.sum("g")).alias("p")).collect():
                depth = r.node.bit_length() - 1
                node = self.nodes[r.node] = Split(depth, r.n, r.p, found.get(r.node, []) if depth < self.depth else [])
                node.fixed = self.kind == "random_upper" and depth < self.top
                node.used = (0 if node.cands else None) if node.fixed else node.best()
                if self.kind == "robust_split" and node.used is not None:
                    node.fixed = node.is_robust(self.budget)
                if node.used is not None:
                    following += [2 * r.node, 2 * r.node + 1]
            rows = cut(self._routed(rows, frontier))
            frontier = following
        return rows

    def _routed(self, rows: DataFrame, at: list[int]) -> DataFrame:
        marks = [(k, *self.nodes[k].cands[self.nodes[k].used][:2]) for k in at if k in self.nodes and self.nodes[k].used is not None]
        if not marks:
            return rows
        found = F.broadcast(rows.sparkSession.createDataFrame(marks, "node int, f int, s int"))  # bounded by the tree
        side = F.when(F.get("codes", F.col("f")) >= F.col("s"), 1).otherwise(0)
        return rows.join(found, "node", "left").withColumn("node", F.when(F.col("f").isNull(), F.col("node")).otherwise(F.col("node") * 2 + side)).drop("f", "s")

    def delete(self, ids: DataFrame) -> int:
        """Removes rows; the number of sub-trees that had to be grown anew."""
        gone = self.rows.join(ids.select("id").distinct(), "id", "left_semi")
        path = F.transform(F.sequence(F.lit(0), F.length(F.bin("node")) - 1), lambda d: F.floor(F.col("node") / F.pow(F.lit(2), d)).cast("int"))
        steps = cut(gone.select("y", "codes", F.explode(path).alias("node")))
        for r in steps.groupBy("node").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("p")).collect():
            self.nodes[r.node].n -= r.n
            self.nodes[r.node].p -= r.p
        cands = [(k, i, c[0], c[1]) for k, v in self.nodes.items() for i, c in enumerate(v.cands)]
        if cands:
            table = F.broadcast(self.rows.sparkSession.createDataFrame(cands, "node int, i int, f int, s int"))
            lost = steps.join(table, "node").where(F.get("codes", F.col("f")) < F.col("s")).groupBy("node", "i").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("p"))
            for r in lost.collect():
                self.nodes[r.node].cands[r.i][2] -= r.n
                self.nodes[r.node].cands[r.i][3] -= r.p
        self.rows = cut(self.rows.join(ids.select("id").distinct(), "id", "left_anti"))
        changed = [k for k, v in self.nodes.items() if not v.fixed and v.used is not None and v.best() != v.used]
        roots = [k for k in changed if not any(k >> d in changed for d in range(1, k.bit_length()))]
        if roots:
            below = F.coalesce(*[F.when(F.expr(f"node >= {k} AND floor(node / pow(2, length(bin(node)) - {k.bit_length()})) = {k}"), k) for k in roots], F.col("node"))
            self.nodes = {k: v for k, v in self.nodes.items() if not any(k >> d in roots for d in range(k.bit_length()))}
            self.rows = self._grown(self.rows.withColumn("node", below.cast("int")), roots)
        return len(roots)

    def score(self, df: DataFrame) -> DataFrame:
        """``df`` with score: share of positives less a half."""

        def walk(k: int) -> Column:
            v = self.nodes.get(k)
            if v is None or not v.n:
                return F.lit(0.0)
            if v.used is None:
                return F.lit(v.p / v.n - 0.5)
            f, s = v.cands[v.used][:2]
            return F.when(F.get("codes", F.lit(f)) < s, walk(2 * k)).otherwise(walk(2 * k + 1))

        return df.withColumn("score", walk(1))


def retrained(df: DataFrame, ids: DataFrame, params: boost.Params, runs: int = 1) -> boost.Model:
    """The costly truth: the model learned from what remains, with the same draws."""
    left = packed.matched(df, ids, "left_anti")
    return boost.learn(packed.stored(left)[0] if packed.is_packed(left) else left, params, runs)


def library(df: DataFrame, test: DataFrame, kind: str, loss: str, trees: int = 10, depth: int = 5) -> DataFrame:
    """``test`` with score by one of the library's trees: boosted, single or forest."""
    model = fitted(df, kind, loss, trees, depth)
    found = model.transform(_vectors(test))
    return found.withColumn("score", F.col("prediction") - (0.5 if loss == "logistic" else 0.0)).select("id", "y", "codes", "score")


def _vectors(df: DataFrame) -> DataFrame:
    return df.withColumn("features", array_to_vector(F.transform("codes", lambda c: c.cast("double"))))


def fitted(df: DataFrame, kind: str, loss: str, trees: int = 10, depth: int = 5):
    """One of the library's tree models, learned from rows with an array of codes."""
    made = {
        ("boosted", "logistic"): lambda: classification.GBTClassifier(labelCol="y", maxIter=trees, maxDepth=depth), ("boosted", "squared"): lambda: regression.GBTRegressor(labelCol="y", maxIter=trees, maxDepth=depth),
        ("single", "logistic"): lambda: classification.DecisionTreeClassifier(labelCol="y", maxDepth=depth), ("single", "squared"): lambda: regression.DecisionTreeRegressor(labelCol="y", maxDepth=depth),
        ("forest", "logistic"): lambda: classification.RandomForestClassifier(labelCol="y", numTrees=trees, maxDepth=depth, seed=7), ("forest", "squared"): lambda: regression.RandomForestRegressor(labelCol="y", numTrees=trees, maxDepth=depth, seed=7),
    }
    return made[kind, loss]().fit(_vectors(df))


@dataclass
class Shards:
    """Rows dealt to shards by hash, one plain model each, predictions averaged; a deletion retrains the shards it meets."""

    params: boost.Params
    shards: int = 4

    def learn(self, df: DataFrame) -> Shards:
        self.df = df.withColumn("shard", F.floor(uniform(F.col("id"), "shard") * self.shards).cast("int"))
        self.models = {k: boost.learn(self.df.where(F.col("shard") == k), self.params) for k in range(self.shards)}
        return self

    def delete(self, ids: DataFrame) -> int:
        met = [r.shard for r in self.df.join(ids.select("id"), "id", "left_semi").select("shard").distinct().collect()]
        self.df = cut(self.df.join(ids.select("id"), "id", "left_anti"))
        self.models |= {k: boost.learn(self.df.where(F.col("shard") == k), self.params) for k in met}
        return len(met)

    def score(self, df: DataFrame) -> DataFrame:
        out = df.withColumns({"run": F.lit(0), "total": F.lit(0.0)})
        for m in self.models.values():
            out = boost.scored(out, m).withColumn("total", F.col("total") + F.col("score") / self.shards)
        return out.drop("score").withColumnRenamed("total", "score")
