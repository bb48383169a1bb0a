"""Learning: gradients, bagging, random rounding, level-wise growth of robust trees, for any number of replicas at once.

A model is a handful of small lists (nodes, and sums by slot of each node's remembered candidates) and the rows it was learned
from, stored once with packed codes (``packed.py``). The ledger, each tree's and row's rounded gradients and leaf, is derived from
these: its draws are functions of the id, and gradients follow from the trees as they were learned (``origin``). Sums are of whole
numbers, so they do not depend on partitioning, and a deletion subtracts exactly. A tree writes the rounded rows of its bags (codes
once, and two numbers for each replica) and removes them when it is grown. Each level is one job over them: each task adds up its histograms before the
only shuffle, whose size depends on nodes, features and cells alone; the driver chooses the splits from the level's histogram.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.functions.draws import gradients, random_round, steps, uniform
from erasegb.operators import gain, packed


@dataclass(frozen=True)
class Params:
    loss: str = "logistic"
    trees: int = 10
    depth: int = 5
    rate: float = 0.3
    lam: float = 0.0
    gamma: float = 0.0
    half: bool = True
    bits: int = 8
    k: int = 8
    delta: float = 0.05
    relative_gap: bool = True
    parts: int = 2
    bagging: str = "cycle"
    intervals: int | None = 16
    label_range: float = 1.0
    bin_share: int = 256
    max_bin: int | None = None
    binning: str = "dyadic"
    bins: int = 64
    h_min: float = 1.0
    stop_on_negative_gain: bool = False
    seed: int = 0

    @property
    def steps(self) -> tuple[float, float]:
        return steps(self.loss, self.intervals, self.label_range)

    @classmethod
    def plain(cls, **more) -> Params:
        """The plain booster: one candidate at a time, the best feature, every row, no rounding, equal-frequency bins."""
        return replace(cls(k=0, delta=-1.0, parts=1, intervals=None, binning="equal_frequency", stop_on_negative_gain=True), **more)


@dataclass
class Node:
    """One node of one tree of one replica; slots hold [n, g, h] left of, between and right of the candidates."""

    run: int
    tree: int
    node: int
    depth: int
    n: int
    g: int
    h: int
    f: int = -1
    s: int = 0
    cands: list[int] = field(default_factory=list)
    slots: list[list[int]] = field(default_factory=list)

    @property
    def is_leaf(self) -> bool:
        return self.f < 0


@dataclass
class Model:
    params: Params
    nodes: dict[tuple[int, int, int], Node]
    base: DataFrame  # id, y, packed codes of the rows that the model holds
    runs: int
    rows: int
    max_bin: int
    removed: int = 0
    version: int = 0
    #: The nodes as learned: later trees' gradients come from these, also after a deletion.
    origin: dict[tuple[int, int, int], Node] | None = None

    def weight(self, node: Node) -> float:
        step_g, step_h = self.params.steps
        below = node.h * step_h + self.params.lam
        return -node.g * step_g / below if below > 0 else 0.0

    @property
    def trees(self) -> list[int]:
        return sorted({t for _, t, _ in self.nodes})

    @property
    def ledger(self) -> DataFrame:
        """run, tree, id, codes, g, h, leaf of every row in every tree whose bag holds it; derived, not stored."""
        return lines(self, replicated(self.base, self.runs))


NODE_SCHEMA = "run int, tree int, node int, depth int, is_leaf boolean, f int, s int, cands array<int>, n bigint, g bigint, h bigint, w double"


def nodes_frame(spark: SparkSession, model: Model) -> DataFrame:
    """The nodes as a table: at most replicas x trees x 2^(depth + 1) lines."""
    rows = [(v.run, v.tree, v.node, v.depth, v.is_leaf, v.f, v.s, v.cands, v.n, v.g, v.h, model.weight(v) if v.is_leaf else None) for v in model.nodes.values()]
    return spark.createDataFrame(rows, NODE_SCHEMA)


def part_of(key: Column, salt: str, parts: int) -> Column:
    return F.floor(uniform(key, salt) * parts).cast("int")


def bag(df: DataFrame, params: Params, tree: int) -> DataFrame:
    """The rows tree ``tree`` (from 0) learns from: disjoint parts in turn, or an independent sample of the same size."""
    return df if params.parts == 1 else df.where(bagged(params, tree, F.col("run")))


def bagged(params: Params, tree: int, run: Column) -> Column:
    """Whether a replica's bag of the tree holds the row."""
    salt = F.concat(F.lit(f"bag{params.seed}/"), run.cast("string"))
    if params.bagging == "cycle":
        return F.floor(uniform(F.col("id"), salt) * params.parts) == tree % params.parts
    return uniform(F.col("id"), F.concat(salt, F.lit(f"/{tree}"))) < 1.0 / params.parts


def rounded(df: DataFrame, params: Params, tree: int) -> DataFrame:
    """run, id, codes and whole-number g and h."""
    g, h = whole(params, tree, F.col("run"), F.col("score"))
    return df.select("run", "id", "codes", g.alias("g"), h.alias("h"))


def whole(params: Params, tree: int, run: Column, score: Column) -> tuple[Column, Column]:
    """g and h of a row in a tree of a replica, rounded to whole numbers of their steps."""
    step_g, step_h = params.steps
    g, h = gradients(params.loss, F.col("y"), score)
    tag = lambda c: F.concat(F.lit(f"{c}{params.seed}/{tree}/"), run.cast("string"))
    if params.loss == "squared":  # one step each: there is nothing to draw
        wholes = F.lit(round(1.0 / step_h)).cast("long")
    elif params.intervals is None:
        wholes = F.round(h / step_h).cast("long")
    else:
        wholes = random_round(h / step_h, uniform(F.col("id"), tag("hq")))
    return F.round(g / step_g).cast("long") if params.intervals is None else random_round(g / step_g, uniform(F.col("id"), tag("gq"))), wholes


def histogram(rows: DataFrame, keys: list[str]) -> DataFrame:
    """keys, f, cell, n, g, h of all features; partial sums move, rows do not."""
    each = rows.select(*keys, "g", "h", F.posexplode("codes").alias("f", "cell"))
    return each.groupBy(*keys, "f", "cell").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"))


def route(rows: DataFrame, found: DataFrame) -> DataFrame:
    """Rows with their next node: left iff the code is below the threshold; rows of nodes without a split stay."""
    at = rows.join(F.broadcast(found.select("run", "node", F.col("f").alias("__f"), F.col("s").alias("__s"))), ["run", "node"], "left")  # at most replicas x 2^depth lines
    side = F.when(F.get("codes", F.col("__f")) >= F.col("__s"), 1).otherwise(0)
    return at.withColumn("node", F.when(F.col("__f").isNull(), F.col("node")).otherwise(F.col("node") * 2 + side)).drop("__f", "__s")


def replicated(base: DataFrame, runs: int | range) -> DataFrame:
    runs = range(runs) if isinstance(runs, int) else runs
    return base.withColumn("run", F.explode(F.sequence(F.lit(runs[0]), F.lit(runs[-1]))))  # replicas: a parameter


def learned_from(base: DataFrame, model: Model, tree: int) -> DataFrame:
    """run, id, codes, g, h: the rounded rows of a tree's bag, by the trees before it as they were learned."""
    nodes = model.nodes if model.origin is None else model.origin
    before = Model(model.params, {k: v for k, v in nodes.items() if k[1] < tree}, model.base, model.runs, model.rows, model.max_bin)
    return rounded(walked(bag(base, model.params, tree), before), model.params, tree)


def side_by_side(base: DataFrame, model: Model, tree: int) -> DataFrame:
    """codes, and g0, h0, g1, h1, ... of the replicas, null where a bag lacks the row: what ``learned_from`` gives, a row for each id.

    ``model`` holds the trees before this one. Codes are kept once for all replicas; rows that no bag holds are left out.
    """
    params, runs = model.params, model.runs
    rows = base.select("id", "y", "codes")
    if params.parts > 1:
        rows = rows.where(F.exists(F.sequence(F.lit(0), F.lit(runs - 1)), lambda r: bagged(params, tree, r)))
    scores = F.array_repeat(F.lit(0.0), runs)
    steps_ = [(*arrays(model, t), deepest(model, t)) for t in model.trees]
    if steps_:
        dtype = packed.kind(params.bits)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                codes, found = packed.codes_of(b.column(2), dtype), np.zeros((runs, b.num_rows))
                for f, s, w, depth in steps_:
                    for r in range(runs):
                        found[r] += w[r, packed.walk(codes, r, f, s, depth)]
                ends = pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * np.int32(runs))
                yield pa.RecordBatch.from_arrays([*b.columns, pa.ListArray.from_arrays(ends, pa.array(found.T.ravel()))], names=["id", "y", "codes", "scores"])

        rows = rows.mapInArrow(run, ", ".join([f"{c.name} {c.dataType.simpleString()}" for c in rows.schema] + ["scores array<double>"]))
        scores = F.col("scores")

    def numbers(score: Column, r: Column) -> Column:
        both = F.struct(*[x.alias(c) for c, x in zip("gh", whole(params, tree, r, score), strict=True)])
        return F.when(bagged(params, tree, r), both) if params.parts > 1 else both

    # One expression for all replicas: a column of its own for each takes longer to plan than to run.
    rows = rows.select("codes", F.transform(scores, numbers).alias("sums"))
    return rows.selectExpr("codes", *[f"sums[{r}].{c} AS {c}{r}" for r in range(runs) for c in "gh"])


LEDGER = "run int, tree int, id string, codes array<int>, g bigint, h bigint, leaf int"


def lines(model: Model, rows: DataFrame, trees: Sequence[int] | None = None) -> DataFrame:
    """Ledger lines of ``rows`` (run, id, y, packed codes; with a column ``tree``, of those trees alone)."""
    dtype = packed.kind(model.params.bits)
    out = None
    for tree in model.trees if trees is None else trees:
        f, s, _ = arrays(model, tree, ends=False)
        depth = deepest(model, tree)

        def run(batches: Iterator[pa.RecordBatch], f=f, s=s, depth=depth, tree=tree) -> Iterator[pa.RecordBatch]:
            for b in batches:
                codes = packed.codes_of(b.column(2), dtype)
                of, n = b.column(0).to_numpy(), b.num_rows
                leaf = packed.walk(codes, of, f, s, depth).astype(np.int32)
                plain = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * np.int32(codes.shape[1])), pa.array(codes.ravel().astype(np.int32)))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.full(n, tree, np.int32)), b.column(1), plain, b.column(3), b.column(4), pa.array(leaf)], names=["run", "tree", "id", "codes", "g", "h", "leaf"])

        part = learned_from(rows.where(F.col("tree") == tree).drop("tree") if "tree" in rows.columns else rows, model, tree)
        part = part.select("run", F.col("id").cast("string").alias("id"), "codes", "g", "h").mapInArrow(run, LEDGER)
        out = part if out is None else out.unionByName(part)
    return out


def grow(rows: DataFrame, params: Params, tree: int, t: int, runs: int, features: int | None = None) -> list[Node]:
    """The nodes of one tree of every replica, from its rows side by side; ``features`` (asked of a row if not given) bounds what a job holds."""
    nodes: dict[tuple[int, int], Node] = {}
    if features is None:
        features = width(rows, params.bits)
    step_h = params.steps[1]
    salt = f"feat{params.seed}/{tree}"
    f = np.full((runs, 2 << params.depth), -1, np.int64)
    s = np.zeros_like(f)
    for depth in range(params.depth + 1):
        last = depth == params.depth
        found = False
        for group in packed.replica_groups(runs, 1 << depth, 1 if last else features, 1 if last else 1 << params.bits):
            hist = packed.histogram(rows, f, s, depth, params.bits, last, group).toArrow()  # packed.CELLS lines, or one replica's, at most
            c = gain.ordered({k: hist.column(k).to_numpy() for k in ("run", "node", "f", "cell", "n", "g", "h")})
            at = gain.starts(c["run"], c["node"])
            ends = np.append(at[1:], len(c["n"])).tolist()
            spans = {}
            for i, j in zip(at.tolist(), ends, strict=True):
                run, node, k = int(c["run"][i]), int(c["node"][i]), int(np.searchsorted(c["f"][i:j], 0, "right")) + i
                spans[run, node] = i, j
                nodes[run, node] = Node(run, tree, node, depth, *(int(c[x][i:k].sum()) for x in ("n", "g", "h")))
            if last:
                continue
            for (run, node), (feature, best, cands, top) in gain.chosen(c, t, params, salt).items():
                v = nodes[run, node]
                if v.h * step_h < params.h_min or top is None or (params.stop_on_negative_gain and top < 0):
                    continue
                v.f, v.s, v.cands = feature, best, cands
                i, j = spans[run, node]
                i, j = (i + int(np.searchsorted(c["f"][i:j], feature, side)) for side in ("left", "right"))
                slot = np.searchsorted(v.cands, c["cell"][i:j], "right")
                v.slots = [[int(c[k][i:j][slot == x].sum()) for k in ("n", "g", "h")] for x in range(len(v.cands) + 1)]
                f[run, node], s[run, node] = feature, best
                found = True
        if not found:
            break
    return list(nodes.values())


def width(rows: DataFrame, bits: int) -> int:
    """Features of the rows, by the first one's codes."""
    one = rows.select("codes").first()
    return len(one.codes) // packed.kind(bits).itemsize if one is not None else 1


def compiled(df: DataFrame, model: Model, trees: list[int] | None = None, start: Column | None = None) -> DataFrame:
    """``df`` (run, codes, ...) with ``score``: a compiled walk of every tree, no join.

    One projection, in which each replica has a branch of its own: for small models.
    """
    rate = model.params.rate
    by_tree: dict[tuple[int, int], dict[int, Node]] = {}
    for (run, tree, node), v in model.nodes.items():
        if trees is None or tree in trees:
            by_tree.setdefault((run, tree), {})[node] = v

    def walk(nodes: dict[int, Node], at: int) -> Column:
        v = nodes[at]
        left, right = 2 * at, 2 * at + 1
        if v.is_leaf or left not in nodes and right not in nodes:
            return F.lit(rate * model.weight(v))
        sides = [walk(nodes, x) if x in nodes else F.lit(0.0) for x in (left, right)]
        return F.when(F.get("codes", F.lit(v.f)) < v.s, sides[0]).otherwise(sides[1])

    out = df.withColumn("score", start if start is not None else F.lit(0.0))
    for tree in sorted({t for _, t in by_tree}):
        value = None
        for run in sorted(r for r, t in by_tree if t == tree):
            branch = walk(by_tree[run, tree], 1)
            value = F.when(F.col("run") == run, branch) if value is None else value.when(F.col("run") == run, branch)
        out = out.withColumn("score", F.col("score") + F.coalesce(value, F.lit(0.0)))
    return out


def deepest(model: Model, tree: int) -> int:
    return max((v.depth for (_, t, _), v in model.nodes.items() if t == tree), default=0)


def arrays(model: Model, tree: int, ends: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features (-1: no split), thresholds and weights of a tree by replica and node; with ``ends``, a split without children is an end."""
    shape = (model.runs, 2 << deepest(model, tree))
    f, s, w = np.full(shape, -1, np.int64), np.zeros(shape, np.int64), np.zeros(shape)
    for (run, t, k), v in model.nodes.items():
        if t == tree:
            if not v.is_leaf and (not ends or (run, t, 2 * k) in model.nodes or (run, t, 2 * k + 1) in model.nodes):
                f[run, k], s[run, k] = v.f, v.s
            else:
                w[run, k] = model.params.rate * model.weight(v)
    return f, s, w


def walked(df: DataFrame, model: Model, trees: Sequence[int] | None = None, start: Column | None = None) -> DataFrame:
    """``df`` with ``score`` by walking arrays of nodes over batches: neither plan nor code grows with the model."""
    out = df.withColumn("score", start if start is not None else F.lit(0.0))
    steps_ = [(*arrays(model, t), deepest(model, t)) for t in model.trees if trees is None or t in trees]
    if not steps_:
        return out
    at, of, last = (out.columns.index(c) for c in ("codes", "run", "score"))
    dtype, runs = packed.kind(model.params.bits), model.runs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes, r = packed.codes_of(b.column(at), dtype), b.column(of).to_numpy()
            known = r < runs
            score = b.column(last).to_numpy(zero_copy_only=False).copy()
            for f, s, w, depth in steps_:
                place = np.where(known, r, 0)
                score += np.where(known, w[place, packed.walk(codes, place, f, s, depth)], 0.0)
            yield pa.RecordBatch.from_arrays([pa.array(score) if i == last else c for i, c in enumerate(b.columns)], names=b.schema.names)

    return out.mapInArrow(run, out.schema)


#: Nodes of the trees that take part, of all replicas, above which scoring walks arrays instead of compiling.
COMPILED_NODES = 256


def scored(df: DataFrame, model: Model, trees: list[int] | None = None, start: Column | None = None) -> DataFrame:
    """``df`` (run, codes, ...) with ``score``, the sum of the leaves that a row reaches."""
    size = sum(trees is None or t in trees for _, t, _ in model.nodes)
    return (compiled if size <= COMPILED_NODES and not packed.is_packed(df) else walked)(df, model, trees, start)


def learn(df: DataFrame, params: Params, runs: int = 1) -> Model:
    """A model of ``df`` (id, y, codes); replicas differ in their draws alone. Rows with packed codes are stored already."""
    spark = df.sparkSession
    base = df.select("id", "y", "codes")
    if not packed.is_packed(df):
        base, _ = packed.stored(packed.packed(base, params.bits))
    n = base.count()
    t = params.max_bin if params.max_bin is not None else max(1, n // params.bin_share)
    model = Model(params, {}, base, runs, n, t)
    features = width(base, params.bits)
    for tree in range(params.trees):
        rows, folder = packed.stored(side_by_side(base, model, tree))
        nodes = grow(rows, params, tree, t, runs, features)
        packed.dropped(spark, folder)
        model.nodes |= {(v.run, tree, v.node): v for v in nodes}
    model.origin = model.nodes
    return model
