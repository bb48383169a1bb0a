"""Gains of candidates, scores of neighbourhoods, and the choice of feature and threshold, for all nodes at once.

Everything here works on lines of bins (a bounded number for each node and feature), by windows that share one exchange.
"""

from __future__ import annotations

from collections.abc import Sequence
from hashlib import md5

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.functions.draws import split_gain, uniform


def candidate_gains(bins: DataFrame, keys: Sequence[str], step_g: float = 1.0, step_h: float = 1.0, lam: float = 0.0, gamma: float = 0.0, half: bool = True) -> DataFrame:
    """keys, s, gain of each candidate, and the sums left of it (gl, hl, nl) and of the node (g, h, n)."""
    line = W.partitionBy(*keys)
    before = line.orderBy("lo").rowsBetween(W.unboundedPreceding, -1)
    left = {f"{c}l": F.sum(c).over(before) for c in ("n", "g", "h")}
    every = {f"{c}t": F.sum(c).over(line) for c in ("n", "g", "h")}
    at = bins.withColumns({**left, **every}).where("nl is not null")
    gain = split_gain(F.col("gl") * step_g, F.col("hl") * step_h, F.col("gt") * step_g, F.col("ht") * step_h, lam, gamma, half)
    return at.select(*keys, F.col("lo").alias("s"), gain.alias("gain"), "nl", "gl", "hl", "nt", "gt", "ht")


def neighbourhood_scores(gains: DataFrame, keys: Sequence[str], k: int) -> DataFrame:
    """keys, s_first, s_last, score (mean of k + 1 neighbouring gains), members, cands; one frame of all where there are fewer."""
    line = W.partitionBy(*keys).orderBy("s")
    frame = line.rowsBetween(0, k)
    scored = gains.withColumns({
        "members": F.count(F.lit(1)).over(frame), "score": F.avg(F.coalesce("gain", F.lit(0.0))).over(frame), "cands": F.collect_list("s").over(frame),
        "best": F.max_by("s", F.struct(F.coalesce("gain", F.lit(0.0)), -F.col("s"))).over(frame), "top": F.max("gain").over(frame), "at": F.row_number().over(line),
        "of": F.count(F.lit(1)).over(W.partitionBy(*keys)),
    })
    whole = (F.col("members") == k + 1) | ((F.col("of") <= k) & (F.col("at") == 1))
    return scored.where(whole).select(*keys, F.col("s").alias("s_first"), F.element_at("cands", -1).alias("s_last"), "score", "members", "cands", "best", "top", "nt", "gt", "ht")


def best_per_feature(scores: DataFrame, keys: Sequence[str]) -> DataFrame:
    """The best neighbourhood of each node and feature; ties by the lower candidate."""
    rank = F.row_number().over(W.partitionBy(*keys, "f").orderBy(F.desc("score"), "s_first"))
    return scores.withColumn("rank", rank).where("rank = 1").drop("rank")


def ranked_features(best: DataFrame, keys: Sequence[str], delta: float, relative: bool) -> DataFrame:
    """``best`` with rank, gap to the next feature, and eligible: how many stand above the first gap of more than delta."""
    line = W.partitionBy(*keys)
    order = line.orderBy(F.desc("score"), "f")
    gap = F.col("score") - F.lead("score").over(order)
    bar = F.lit(delta) * F.abs(F.max("score").over(line)) if relative else F.lit(delta)
    ranked = best.withColumns({"rank": F.row_number().over(order), "gap": gap, "bar": bar, "features": F.count(F.lit(1)).over(line)})
    return ranked.withColumn("eligible", F.coalesce(F.min(F.when(F.col("gap") > F.col("bar"), F.col("rank"))).over(line), F.col("features")))


def choose_feature(best: DataFrame, keys: Sequence[str], delta: float, relative: bool, salt: Column) -> DataFrame:
    """One line per node: drawn uniformly among the features above the first gap of more than delta in descending scores.

    Without such a gap every feature may be drawn; a negative delta stops at the best feature.
    """
    ranked = ranked_features(best, keys, delta, relative)
    drawn = F.floor(uniform(F.concat_ws("/", *keys), salt) * F.col("eligible")) + 1
    return ranked.where(F.col("rank") == drawn).drop("rank", "gap", "bar", "features")


def splits(hist_bins: DataFrame, keys: Sequence[str], params, salt: Column) -> DataFrame:
    """From leaf bins (keys, f, lo, hi, n, g, h) to one split per node: f, s, cands, gain of s, score and the node's sums."""
    step_g, step_h = params.steps
    gains = candidate_gains(hist_bins, [*keys, "f"], step_g, step_h, params.lam, params.gamma, params.half)
    best = best_per_feature(neighbourhood_scores(gains, [*keys, "f"], params.k), keys)
    chosen = choose_feature(best, keys, params.delta, params.relative_gap, salt)
    return chosen.select(*keys, "f", F.col("best").cast("int").alias("s"), F.col("cands").cast("array<int>").alias("cands"), F.col("top").alias("gain"), "score", "eligible")


# The same choice on the driver, for the histogram of a level that is there already: a plan of some ten windows for each level
# takes longer than a small table is worth. Sums are added in the order in which the windows add them, so scores are equal.


def ordered(c: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """A level's histogram by replica, node, feature and cell."""
    order = np.lexsort((c["cell"], c["f"], c["node"], c["run"]))
    return {k: v[order] for k, v in c.items()}


def starts(*columns: np.ndarray) -> np.ndarray:
    """The places at which any of the columns differs from the place before, the first included."""
    if not len(columns[0]):
        return np.zeros(0, np.int64)
    return np.flatnonzero(np.append(True, np.any([c[1:] != c[:-1] for c in columns], axis=0)))


def _before(v: np.ndarray, at: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Sums of what precedes each place in its group; groups start at ``at``."""
    total = np.cumsum(v) - v
    return total - np.repeat(total[at], size)


def _binned(of: np.ndarray, cell: np.ndarray, sums: np.ndarray, t: int, params) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Group, lower end and sums (n, g, h) of the leaf bins of each group (a node and feature), as ``bintree.binned`` has them."""
    n = sums[0]
    if params.binning == "every":
        return of, cell, sums
    if params.binning != "dyadic":
        if params.binning == "equal_width":
            place = cell // ((1 << params.bits) // params.bins)
        else:
            at = starts(of)
            size = np.diff(np.append(at, len(of)))
            place = np.floor(_before(n, at, size) * params.bins / np.repeat(np.add.reduceat(n, at), size))
        at = starts(of, place)
        return of[at], cell[at], np.add.reduceat(sums, at, axis=1)
    # Cells go up from the leaves of the grid: a bin is a leaf iff it holds no more than t, or is one cell, and its parent holds more.
    depth = np.full(len(cell), params.bits)
    for d in range(params.bits - 1, -1, -1):
        at = starts(of, cell >> (params.bits - d))
        held = np.repeat(np.add.reduceat(n, at), np.diff(np.append(at, len(n))))
        depth = np.where(held <= t, d, depth)
    low = cell >> (params.bits - depth) << (params.bits - depth)
    at = starts(of, low)
    return of[at], low[at], np.add.reduceat(sums, at, axis=1)


def chosen(c: dict[str, np.ndarray], t: int, params, salt: str) -> dict[tuple[int, int], tuple[int, int, list[int], float | None]]:
    """(run, node) -> (f, s, cands, gain of the best of them) from a level's histogram; what ``splits`` gives of its bins.

    All nodes and features are scored at once: with a hundred replicas a level has some ten thousand of them.
    """
    c = ordered(c)
    cell, sums = c["cell"].astype(np.int64), np.array([c[k] for k in ("n", "g", "h")], np.int64)
    heads = starts(c["run"], c["node"], c["f"])
    if not len(heads):
        return {}
    of, low, sums = _binned(np.repeat(np.arange(len(heads)), np.diff(np.append(heads, len(cell)))), cell, sums, t, params)
    at = starts(of)
    size = np.diff(np.append(at, len(of)))
    step_g, step_h = params.steps
    spread = lambda v: np.repeat(np.add.reduceat(v, at), size)
    g, h = spread(sums[1]) * step_g, spread(sums[2]) * step_h
    gl, hl = _before(sums[1], at, size) * step_g, _before(sums[2], at, size) * step_h

    def part(a, b):
        b = np.asarray(b + params.lam, float)
        return a * a / np.where(b > 0, b, np.nan)

    found = (0.5 if params.half else 1.0) * (part(gl, hl) + part(g - gl, h - hl) - part(g, h)) - (params.gamma if params.half else 2 * params.gamma)
    # The lower end of every bin but a group's first is a candidate.
    inner = np.ones(len(of), bool)
    inner[at] = False
    of, s, found = of[inner], low[inner], found[inner]
    if not len(of):
        return {}
    known = np.where(np.isnan(found), 0.0, found)
    at = starts(of)
    count = np.diff(np.append(at, len(of)))
    place = np.arange(len(of)) - np.repeat(at, count)
    wide = np.minimum(params.k + 1, count)
    begins = np.flatnonzero(place <= np.repeat(count - wide, count))
    windows = np.repeat(wide, count)[begins]
    score = np.zeros(len(begins))
    for j in range(int(wide.max())):
        here = windows > j
        score[here] = score[here] + known[begins[here] + j]
    score = score / windows
    at = starts(of[begins])
    most = np.repeat(np.maximum.reduceat(score, at), np.diff(np.append(at, len(score))))
    top = np.flatnonzero(score == most)
    top = top[starts(of[begins[top]])]  # the first window of the greatest score
    low_score, first, length, head = -score[top], begins[top], windows[top], heads[of[begins[top]]]
    run, node, feature = (c[k][head].astype(np.int64) for k in ("run", "node", "f"))
    order = np.lexsort((feature, low_score, node, run))
    run, node, feature, first, length, low_score = (x[order] for x in (run, node, feature, first, length, low_score))
    at = starts(run, node)
    size = np.diff(np.append(at, len(run)))
    bar = np.repeat(params.delta * np.abs(low_score[at]) if params.relative_gap else np.full(len(at), params.delta), size)
    gap = np.append(False, np.diff(low_score) > bar[1:])
    gap[at] = False
    ends = np.where(gap, np.arange(len(run)), np.repeat(at + size, size))
    eligible = np.minimum.reduceat(ends, at) - at
    out = {}
    for i, m in zip(at.tolist(), eligible.tolist(), strict=True):
        key = (int(run[i]), int(node[i]))
        drawn = int(md5(f"{salt}:{key[0]}/{key[1]}".encode()).hexdigest()[:8], 16) / 4294967296.0  # draws.uniform
        x = i + int(drawn * m)
        here = slice(first[x], first[x] + length[x])
        gain = None if np.isnan(found[here]).all() else float(np.nanmax(found[here]))
        out[key] = int(feature[x]), int(s[first[x] + int(np.argmax(known[here]))]), s[here].tolist(), gain
    return out
