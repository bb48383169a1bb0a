"""Unlearning: rows leave a learned model without retraining, all trees and replicas at once, level by level.

The frontier holds the rows whose path differs before and after: deleted rows (old path only) and moved rows (old and new path).
At each level its signed sums by slot are aggregated (in part before the shuffle), the touched nodes choose their threshold
anew among the remembered candidates, and residents whose code lies between the old and the new threshold join the frontier. A row
whose paths meet again leaves it. Nodes and their slots live on the driver, bounded by the model; rows never do. One
scan of the stored rows for each level at which some threshold moved is all that grows with the data: it walks the changed trees and
hands on only residents that move. The version that follows stores the remaining rows anew; its leaves follow from its thresholds.

Only ids that the ledger holds count, so a request that is repeated, foreign or empty changes nothing.
"""

from __future__ import annotations

import copy
from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from erasegb.operators import boost, packed
from erasegb.operators.boost import Model, Node

KEY = ["run", "tree", "id"]
#: Ledger lines of deleted rows that are stored at one go; replicas take turns beyond.
LEDGER_LINES = 20_000_000
#: Moved rows that a batch holds.
TOGETHER = 50_000


def best_threshold(model: Model, node: Node) -> int:
    """The candidate of most gain by the node's slots, the lowest of equals."""
    p = model.params
    step_g, step_h = p.steps
    part = lambda g, h: g * step_g * (g * step_g) / (h * step_h + p.lam) if h * step_h + p.lam > 0 else None
    gt, ht = sum(s[1] for s in node.slots), sum(s[2] for s in node.slots)
    best, gl, hl = None, 0, 0
    for c, s in zip(node.cands, node.slots, strict=False):
        gl, hl = gl + s[1], hl + s[2]
        sides = part(gl, hl), part(gt - gl, ht - hl), part(gt, ht)
        gain = 0.0 if None in sides else (0.5 if p.half else 1.0) * (sides[0] + sides[1] - sides[2]) - (p.gamma if p.half else 2 * p.gamma)
        if best is None or gain > best[0]:
            best = gain, c
    return best[1] if best else node.s


def locate(model: Model, ids: DataFrame) -> DataFrame:
    """Ledger lines of the ids: what each tree holds of them."""
    return boost.lines(model, boost.replicated(packed.matched(model.base, ids, "left_semi"), model.runs))


def residents(model: Model, depth: int, marks: list[tuple]) -> DataFrame:
    """run, tree, id, y, codes of the stored rows that stand at a marked node (run, tree, node, f, low, high) with low <= code < high."""
    dtype = packed.kind(model.params.bits)
    nodes = {t: boost.arrays(model, t, ends=False)[:2] for t in sorted({m[1] for m in marks})}
    kind = model.base.schema["id"].dataType.simpleString()
    by_tree: dict[tuple[int, int], list[tuple]] = {}
    for r, t, *mark in marks:
        by_tree.setdefault((r, t), []).append(mark)

    def together(b: pa.RecordBatch, found: list[tuple]) -> pa.RecordBatch:
        run, tree = (pa.array(np.repeat([x[i] for x in found], [len(x[2]) for x in found]).astype(np.int32)) for i in (0, 1))
        at = pa.array(np.concatenate([x[2] for x in found]))
        return pa.RecordBatch.from_arrays([run, tree, *[c.take(at) for c in b.columns]], names=["run", "tree", "id", "y", "codes"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes = packed.codes_of(b.column(2), dtype)
            found, n = [], 0
            for (r, t), of in by_tree.items():
                reached = packed.walk(codes, r, *nodes[t], depth)
                for node, f, low, high in of:
                    at = np.flatnonzero((reached == node) & (codes[:, f] >= low) & (codes[:, f] < high))
                    if len(at):
                        found.append((r, t, at))
                        n += len(at)
                # Few rows of each of many marks travel together.
                if n >= TOGETHER:
                    yield together(b, found)
                    found, n = [], 0
            if found:
                yield together(b, found)

    return model.base.select("id", "y", "codes").mapInArrow(run, f"run int, tree int, id {kind}, y double, codes binary")


def _internal(model: Model, depth: int, s_old: dict, group: range) -> DataFrame | None:
    rows = [(v.run, v.tree, v.node, v.f, s_old.get(k, v.s), v.s, v.cands) for k, v in model.nodes.items() if v.depth == depth and not v.is_leaf and v.run in group]
    return model.base.sparkSession.createDataFrame(rows, "run int, tree int, node int, f int, s_old int, s_new int, cands array<int>") if rows else None


def _subtract(model: Model, now: Model, asked: DataFrame, group: range) -> None:
    """Takes the rows ``asked`` out of the nodes of ``now``, level by level, for the replicas of the group."""
    out, spark = now.nodes, model.base.sparkSession
    gone, at_front = packed.stored(boost.lines(model, boost.replicated(asked, group)).select("run", "tree", "id", "codes", "g", "h"))
    front = gone.withColumns({"old": F.lit(1), "new": F.lit(None).cast("int")})
    deepest = max(v.depth for v in out.values())
    for depth in range(deepest + 1):
        inner = _internal(now, depth, {}, group)
        both = front.select("run", "tree", "codes", "g", "h", F.inline(F.array(F.struct(F.col("old").alias("node"), F.lit(-1).alias("sign")), F.struct(F.col("new").alias("node"), F.lit(1).alias("sign"))))).where("node is not null")
        if inner is not None:
            both = both.join(F.broadcast(inner), ["run", "tree", "node"], "left")  # bounded by the model
            slot = F.when(F.col("f").isNull(), -1).otherwise(F.size(F.filter("cands", lambda c: c <= F.get("codes", F.col("f")))))
        else:
            slot = F.lit(-1)
        deltas = both.groupBy("run", "tree", "node", slot.alias("slot")).agg(F.sum("sign").alias("n"), F.sum(F.col("sign") * F.col("g")).alias("g"), F.sum(F.col("sign") * F.col("h")).alias("h")).collect()
        touched = set()
        for d in deltas:
            key = (d.run, d.tree, d.node)
            node = out.setdefault(key, Node(*key, depth, 0, 0, 0))
            node.n, node.g, node.h = node.n + d.n, node.g + d.g, node.h + d.h
            if d.slot >= 0:
                node.slots[d.slot] = [a + b for a, b in zip(node.slots[d.slot], (d.n, d.g, d.h), strict=True)]
                touched.add(key)
        s_old = {k: out[k].s for k in touched}
        changed = []
        for k in touched:
            out[k].s = best_threshold(now, out[k])
            if out[k].s != s_old[k]:
                changed.append(k)
        inner = _internal(now, depth, s_old, group)
        if inner is None:
            break
        at = front
        for side in ("old", "new"):
            names = inner.select("run", "tree", F.col("node").alias(side), F.col("f").alias(f"f_{side}"), F.col(f"s_{side}").alias(f"t_{side}"))
            at = at.join(F.broadcast(names), ["run", "tree", side], "left")
        child = lambda side: F.when(F.col(f"f_{side}").isNotNull(), F.col(side) * 2 + F.when(F.get("codes", F.col(f"f_{side}")) >= F.col(f"t_{side}"), 1).otherwise(0)).cast("int")
        at = at.withColumns({"to_old": child("old"), "to_new": child("new")})
        following = at.where("to_old is not null or to_new is not null").select(*KEY, "codes", "g", "h", F.col("to_old").alias("old"), F.col("to_new").alias("new"))
        if changed:
            marks = [(*k, out[k].f, min(s_old[k], out[k].s), max(s_old[k], out[k].s)) for k in changed]
            found, at_found = packed.stored(residents(model, depth, marks))
            held = boost.lines(model, found, sorted({k[1] for k in changed})).withColumn("node", F.floor(F.col("leaf") / F.pow(F.lit(2), F.length(F.bin("leaf")) - 1 - depth)).cast("int"))
            shifted = F.broadcast(spark.createDataFrame([(*k, out[k].f, s_old[k], out[k].s) for k in changed], "run int, tree int, node int, f int, s_old int, s_new int"))
            code = F.get("codes", F.col("f"))
            between = held.join(shifted, ["run", "tree", "node"]).join(front.select(*KEY), KEY, "left_anti")
            to = lambda s: (F.col("node") * 2 + F.when(code >= F.col(s), 1).otherwise(0)).cast("int")
            following = following.unionByName(between.select(*KEY, "codes", "g", "h", to("s_old").alias("old"), to("s_new").alias("new")))
        front, at_next = packed.stored(following.where(~F.col("old").eqNullSafe(F.col("new"))))
        packed.dropped(spark, at_front)
        at_front = at_next
        if changed:
            packed.dropped(spark, at_found)
    packed.dropped(spark, at_front)


def collapsed(model: Model) -> dict[tuple[int, int, int], Node]:
    """The nodes, in which one that holds less than ``h_min`` is a leaf without anything below, as it would be if learned anew."""
    step_h = model.params.steps[1]
    small = {k for k, v in model.nodes.items() if not v.is_leaf and v.h * step_h < model.params.h_min}
    if not small:
        return model.nodes
    below = lambda run, tree, node: any((run, tree, node >> d) in small for d in range(1, node.bit_length()))
    return {k: replace(v, f=-1, s=0, cands=[], slots=[]) if k in small else v for k, v in model.nodes.items() if not below(*k)}


def unlearn(model: Model, ids: DataFrame, collapse_small: bool = False) -> Model:
    """The model without the rows ``ids`` (a column id); with ``collapse_small``, nodes that became too small are leaves."""
    out = copy.deepcopy({k: v for k, v in model.nodes.items()})
    now = Model(model.params, out, model.base, model.runs, model.rows, model.max_bin, model.removed, model.version + 1, model.origin)
    spark = model.base.sparkSession
    asked, at_asked = packed.stored(packed.matched(model.base, ids, "left_semi"))
    # Rows that no tree's bag holds are in no ledger, but they are stored, so they go as well.
    lost = asked.select("id").distinct().count()
    now.removed = model.removed + lost
    if not lost:
        packed.dropped(spark, at_asked)
        return now
    each = max(1, lost * len(model.trees) // max(1, model.params.parts))
    size = max(1, LEDGER_LINES // each)
    for i in range(0, model.runs, size):
        _subtract(model, now, asked, range(i, min(model.runs, i + size)))
    if collapse_small:
        now.nodes = collapsed(now)
    now.base, _ = packed.stored(packed.matched(model.base, asked, "left_anti"))
    packed.dropped(spark, at_asked)
    return now


def residue(model: Model, ids: DataFrame) -> int:
    """Ledger lines that still hold any of the ids: 0 after they were unlearned."""
    return locate(model, ids).count()


def recounted(model: Model) -> DataFrame:
    """run, tree, node, n, g, h of every node on the path of every ledger row: what the stored sums must equal."""
    path = F.transform(F.sequence(F.lit(0), F.length(F.bin("leaf")) - 1), lambda d: F.floor(F.col("leaf") / F.pow(F.lit(2), d)).cast("int"))
    return model.ledger.select("run", "tree", "g", "h", F.explode(path).alias("node")).groupBy("run", "tree", "node").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"))


def certificate(after: Model, retrained: Model) -> dict[str, int]:
    """How the unlearned model agrees with the retrained one, node by node; exact if every node agrees in all."""
    keys = after.nodes.keys() | retrained.nodes.keys()
    same = {"nodes": len(keys), "in_both": 0, "same_split": 0, "in_neighbourhood": 0, "same_sums": 0}
    for k in keys:
        a, b = after.nodes.get(k), retrained.nodes.get(k)
        if a is None or b is None:
            continue
        same["in_both"] += 1
        same["same_split"] += (a.f, a.s) == (b.f, b.s)
        same["in_neighbourhood"] += a.f == b.f and (a.is_leaf or b.s in a.cands)
        same["same_sums"] += (a.n, a.g, a.h) == (b.n, b.g, b.h)
    return same


def unlearn_or_retrain(model: Model, df: DataFrame, ids: DataFrame, limit: float = 0.1, runs: int = 1) -> tuple[str, Model]:
    """Unlearns while the deletions of this model's life stay below ``limit`` of its rows; learns anew beyond."""
    from erasegb.operators.boost import learn

    asked = ids.select("id").distinct().join(df.select("id"), "id", "left_semi").count()
    if model.removed + asked > limit * model.rows:
        return "retrained", learn(packed.matched(df, ids, "left_anti"), model.params, runs)
    return "unlearned", unlearn(model, ids)
