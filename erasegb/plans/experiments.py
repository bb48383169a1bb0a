"""The experiment workloads, each as a table of measurements; sizes are parameters, quick ones by default.

Replicas are a key column, so one job a level learns all of them. Predictions are compared on the test rows.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.operators import baselines, bintree, boost, packed, requests, unlearn
from erasegb.operators.boost import Params
from erasegb.plans import metrics, theory
from erasegb.plans.lineage import cut
from erasegb.sources.workloads import BITS, WORKLOADS, is_train, slices

#: A second retraining with other draws.
FLOOR = "M_r2"
RESULT = "experiment string, workload string, setting string, kind string, measure string, value double"


def split(spark: SparkSession, sf_dir: str, workload: str, bits: int = 8) -> tuple[DataFrame, DataFrame, str]:
    """Train rows, test rows and loss of a workload, encoded once."""
    make, loss, share = WORKLOADS[workload]
    rows = cut(make(spark, sf_dir, bits) if workload != "text5000_cls" else make(spark, sf_dir))
    return rows.where(is_train(share)), rows.where(~is_train(share)), loss


def packed_split(spark: SparkSession, sf_dir: str, workload: str, bits: int = 8) -> tuple[DataFrame, DataFrame, str]:
    """As ``split``, with packed codes: stored once, in a folder for each side, and read from there ever after.

    Test rows are stored without their ids, which nothing asks for.
    """
    _, loss, share = WORKLOADS[workload]
    sides = lambda rows: rows.withColumn("train", is_train(share)).withColumn("id", F.when(F.col("train"), F.col("id")))
    both, _ = packed.stored((packed.packed(sides(rows), bits) for rows in slices(spark, sf_dir, workload, bits)), "train")
    return both.where("train").drop("train"), both.where("not train").drop("train", "id"), loss


def _scores(models: dict[str, boost.Model], bits: int):
    """A function of codes: for each kind, scores of every replica (replicas x rows)."""
    steps = {kind: (m.runs, [(*boost.arrays(m, t), boost.deepest(m, t)) for t in m.trees]) for kind, m in models.items()}
    at_once = 1 << 14

    def scores(codes: np.ndarray, take) -> None:
        for i in range(0, len(codes), at_once):
            part, found = codes[i : i + at_once], {}
            for kind, (runs, trees) in steps.items():
                found[kind] = np.zeros((runs, len(part)))
                for f, s, w, depth in trees:
                    for r in range(runs):
                        found[kind][r] += w[r, packed.walk(part, r, f, s, depth)]
            take(i, found)

    return scores


def measured(test: DataFrame, models: dict[str, boost.Model], loss: str, beta: int) -> list[tuple[str, str, float]]:
    """(kind, measure, value): errors of each kind with their deviation, and distances of the others from M_r, mean and deviation.

    The measures of ``metrics`` on rows of packed codes. All scores of a row are made where the row is, and the only lines that
    leave a batch are sums, so no prediction is stored or shuffled. Two passes: the ranges of the scores, then the sums.
    """
    first = next(iter(models.values()))
    dtype, runs, scores = packed.kind(first.params.bits), first.runs, _scores(models, first.params.bits)
    kinds = list(models)
    others = [k for k in kinds if k != "M_r"]

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low, high = dict.fromkeys(kinds, np.inf), dict.fromkeys(kinds, -np.inf)

        def take(_: int, found: dict) -> None:
            for k, v in found.items():
                low[k], high[k] = min(low[k], v.min()), max(high[k], v.max())

        for b in batches:
            scores(packed.codes_of(b.column(0), dtype), take)
        yield pa.RecordBatch.from_arrays([pa.array(kinds), pa.array([low[k] for k in kinds]), pa.array([high[k] for k in kinds])], names=["kind", "lo", "hi"])

    span = {r.kind: (r.lo, r.hi) for r in test.select("codes").mapInArrow(ends, "kind string, lo double, hi double").groupBy("kind").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).collect()}
    spans = {k: (min(span[k][0], span["M_r"][0]), max(span[k][1], span["M_r"][1])) for k in others}

    def counted(v: np.ndarray, lo: float, hi: float) -> np.ndarray:
        place = np.minimum(beta - 1, np.floor((v - lo) / (hi - lo) * beta)).astype(np.int64) if hi > lo else np.zeros(v.shape, np.int64)
        return np.bincount((np.arange(v.shape[1]) * beta + place).ravel(), minlength=v.shape[1] * beta).reshape(-1, beta)

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple[str, str, int], list[float]] = {}

        def add(key: tuple[str, str, int], v: np.ndarray) -> None:
            held = total.setdefault(key, [0, 0.0, 0.0])
            total[key] = [held[0] + len(v), held[1] + float(v.sum()), held[2] + float((v * v).sum())]

        for b in batches:
            y = b.column(1).to_numpy(zero_copy_only=False)

            def take(i: int, found: dict, y: np.ndarray = y) -> None:
                for k, v in found.items():
                    part = y[i : i + v.shape[1]]
                    wrong = ((v > 0) != (part > 0.5)).astype(float) if loss == "logistic" else (v - part) ** 2
                    for r in range(runs):
                        add((k, "error", r), wrong[r])
                for k in others:
                    a, c = (counted(found[x], *spans[k]) for x in ("M_r", k))
                    add((k, "h2", 0), 1.0 - np.sqrt(a * c).sum(axis=1) / runs)

            scores(packed.codes_of(b.column(0), dtype), take)
        rows = [(*k, *v) for k, v in total.items()]
        types = (pa.string(), pa.string(), pa.int32(), pa.int64(), pa.float64(), pa.float64())
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=["kind", "what", "run", "n", "v", "v2"])

    lines = test.select("codes", "y").mapInArrow(sums, "kind string, what string, run int, n bigint, v double, v2 double")
    found = {(r.kind, r.what, r.run): (r.n, r.v, r.v2) for r in lines.groupBy("kind", "what", "run").agg(*[F.sum(c).alias(c) for c in ("n", "v", "v2")]).collect()}
    out = []
    for k in kinds:
        means = np.array([found[k, "error", r][1] / found[k, "error", r][0] for r in range(runs)])
        errors = means if loss == "logistic" else np.sqrt(means)
        out += [(k, "error", float(errors.mean())), (k, "error_sd", float(errors.std(ddof=1)) if runs > 1 else 0.0)]
    for k in others:
        n, v, v2 = found[k, "h2", 0]
        out += [(k, "h2", v / n), (k, "h2_sd", float(np.sqrt(max(0.0, v2 - v * v / n) / (n - 1))) if n > 1 else 0.0)]
    return out


def _drop_rows(spark: SparkSession, held: dict[str, boost.Model]) -> None:
    """Removes the rows that M_d stored; where nothing was deleted it has none of its own."""
    if held["M_d"].base is not held["M"].base:
        packed.dropped(spark, held["M_d"].base.inputFiles()[0].rsplit("/", 1)[0])


def _drop_sides(spark: SparkSession, side: DataFrame) -> None:
    """Removes what ``packed_split`` stored, so that one workload's rows lie on disk at a time."""
    for folder in {at.rsplit("/", 2)[0] for at in side.inputFiles()}:
        packed.dropped(spark, folder)


@dataclass(frozen=True)
class Deletion:
    """Which rows go (at random, or those of the greatest cells of feature ``along``), and how they are unlearned."""

    along: int | None = None
    collapse_small: bool = False

    def ids(self, train: DataFrame, ratio: float, bits: int) -> DataFrame:
        if self.along is None:
            return requests.random_ids(train, ratio)
        return requests.by_range(train.select("id", packed.code(self.along, bits).alias("along")), "along", ratio)


def learned(train: DataFrame, params: Params, runs: int) -> tuple[boost.Model, float]:
    """A model and the seconds that it took."""
    held: dict[str, boost.Model] = {}
    seconds = metrics.timed(lambda: held.update(M=boost.learn(train, params, runs)))
    return held["M"], seconds


def forget(spark: SparkSession, sides: tuple[DataFrame, DataFrame, str] | str, workload: str, params: Params, ratio: float, runs: int, beta: int, before: tuple[boost.Model, float] | None = None, how: Deletion | None = None) -> list[tuple[str, str, float]]:
    """Learns, unlearns and retrains ``runs`` replicas and measures them; seconds of each are measured too.

    ``sides`` is what ``packed_split`` returns, or the folder of the tables; ``before`` is what ``learned`` returns of them, if
    there is one already; ``how`` says what is deleted (a random share) and by which options. What remains is stored once,
    before it is retrained.
    """
    train, test, loss = packed_split(spark, sides, workload, params.bits) if isinstance(sides, str) else sides
    params, how = replace(params, loss=loss), how or Deletion()
    ids, at_ids = packed.stored(how.ids(train, ratio, params.bits))
    model, took = before or learned(train, params, runs)
    held, seconds = {"M": model}, {"M": took}
    seconds["M_d"] = metrics.timed(lambda: held.update(M_d=unlearn.unlearn(held["M"], ids, how.collapse_small)))
    _drop_rows(spark, held)  # its nodes are all that is measured
    left, at_left = packed.stored(packed.matched(train, ids, "left_anti"))
    seconds["M_r"] = metrics.timed(lambda: held.update(M_r=boost.learn(left, params, runs)))
    # The noise floor: what two retrainings differ by when only their draws do.
    seconds[FLOOR] = metrics.timed(lambda: held.update({FLOOR: boost.learn(left, replace(params, seed=params.seed + 1), runs)}))
    for folder in (at_left, at_ids):
        packed.dropped(spark, folder)
    out = measured(test, held, loss, beta) + [(k, "seconds", s) for k, s in seconds.items()]
    same = unlearn.certificate(held["M_d"], held["M_r"])
    return out + [("M_d", f"certificate_{k}", float(v)) for k, v in same.items()]


def rows_of(spark: SparkSession, name: str, found: Sequence[tuple]) -> DataFrame:
    return spark.createDataFrame([(name, *map(str, r[:4]), float(r[4])) for r in found], RESULT)


def sweep(name: str, workload: str | Sequence[str], settings: dict[str, Params], ratios: Sequence[float] = (0.01,), runs: int = 5, beta: int = 10, deletions: dict[str, Deletion] | None = None):
    """An experiment over workloads, settings and deletion ratios as a query; a setting learns once for all ratios.

    ``deletions`` are what else the first setting's model goes through.
    """
    names = (workload,) if isinstance(workload, str) else tuple(workload)

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = []
        for of in names:
            here = {label: replace(p, bits=BITS.get(of, p.bits)) for label, p in settings.items()}
            sides = {bits: packed_split(spark, sf_dir, of, bits) for bits in {p.bits for p in here.values()}}
            for i, (label, p) in enumerate(here.items()):
                train, _, loss = sides[p.bits]
                before = learned(train, replace(p, loss=loss), runs)
                for named, how in {label: None, **({} if i else deletions or {})}.items():
                    found += [(of, f"{named} ratio={ratio}", *m) for ratio in ratios for m in forget(spark, sides[p.bits], of, p, ratio, runs, beta, before, how)]
            for train, _, _ in sides.values():
                _drop_sides(spark, train)
        return rows_of(spark, name, found)

    run.__name__ = name
    return run


#: The published settings: ten trees, two bags in turn, and what distances are estimated with.
WHOLE = Params(trees=10, depth=5, parts=2)
REPLICAS, INTERVALS = 100, 50
#: The feature that correlated deletions follow: the extended price.
PRICE = 1
#: What stands for the five published data sets.
FIVE = ("sales8_cls", "sales54_cls", "text5000_cls", "sales8_reg", "sales90_reg")
ONE = Params(trees=1, depth=3, parts=1, bin_share=64, k=4, rate=1.0)
MANY = Params(trees=2, depth=2, parts=2, bin_share=64, k=4)


def exp_zeta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stability ratio at one percent of every candidate of the first features, with and without a signal."""
    found = []
    for workload in ("sales8_cls", "sales8_reg", "null_cls"):
        train, _, loss = split(spark, sf_dir, workload)
        g = 0.5 - F.col("y") if loss == "logistic" else -F.col("y")
        rows = train.select(g.alias("g"), F.lit(0.25 if loss == "logistic" else 1.0).alias("h"), F.posexplode("codes").alias("f", "lo"))
        bins = rows.groupBy("f", "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum(F.col("g") * F.col("g")).alias("g2"))
        best = theory.zeta(theory.sides(bins, ["f"]), ["f"]).groupBy("f").agg(F.max_by("zeta", "phi").alias("z"), F.max("phi").alias("phi")).orderBy(F.desc("phi")).first()
        found.append((workload, "ratio=0.01", "root", "zeta", 0.01 * best.z))
    return rows_of(spark, "exp_zeta", found)


def exp_bin_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in a bin under three binnings of the price."""
    train, _, _ = split(spark, sf_dir, "sales8_cls")
    hist = boost.histogram(train.select(F.lit(1).alias("node"), F.lit(0).cast("long").alias("g"), F.lit(1).cast("long").alias("h"), F.slice("codes", 2, 1).alias("codes")), ["node"])
    t = max(1, train.count() // 64)
    found = []
    for how in ("dyadic", "equal_width", "equal_frequency"):
        r = bintree.binned(hist, ["node", "f"], t, 8, how).agg(F.max("n").alias("most"), F.stddev_samp("n").alias("sd"), F.avg("n").alias("mean")).first()
        found += [("sales8_cls", how, "bins", "max_over_mean", r.most / r.mean), ("sales8_cls", how, "bins", "sd_over_mean", r.sd / r.mean)]
    return rows_of(spark, "exp_bin_sizes", found)


def exp_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Test error of the robust and the plain booster and of library trees."""
    train, test, loss = split(spark, sf_dir, "sales8_cls")
    found = []
    for name, p in (("robust", replace(MANY, trees=3, depth=3, rate=1.0)), ("plain", Params.plain(trees=3, depth=3, rate=1.0))):
        model = boost.learn(train, replace(p, loss=loss))
        found.append(("sales8_cls", name, "M", "error", metrics.error_rate(boost.scored(test.withColumn("run", F.lit(0)), model)).first().value))
    for kind in ("boosted", "single", "forest"):
        found.append(("sales8_cls", f"library {kind}", "M", "error", metrics.error_rate(baselines.library(train, test, kind, loss, 3, 3)).first().value))
    return rows_of(spark, "exp_accuracy", found)


def exp_baseline_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The candidate trees and sharded retraining: errors of M, M_d and M_r at one percent, and what had to be grown anew."""
    train, test, loss = split(spark, sf_dir, "sales8_cls")
    ids = cut(requests.random_ids(train, 0.01))
    left = train.join(ids, "id", "left_anti")
    found = []
    for kind in ("random_upper", "robust_split"):
        tree = baselines.CandidateTree(kind, depth=3).learn(train)
        error = lambda t: metrics.error_rate(t.score(test)).first().value
        before = error(tree)
        again = tree.delete(ids)
        found += [("sales8_cls", kind, "M", "error", before), ("sales8_cls", kind, "M_d", "error", error(tree)), ("sales8_cls", kind, "M_d", "regrown", again)]
        found.append(("sales8_cls", kind, "M_r", "error", error(baselines.CandidateTree(kind, depth=3).learn(left))))
    shards = baselines.Shards(Params.plain(loss=loss, trees=1, depth=2, rate=1.0), 2).learn(train)
    found += [("sales8_cls", "sharded", "M_d", "regrown", shards.delete(ids)), ("sales8_cls", "sharded", "M_d", "error", metrics.error_rate(shards.score(test)).first().value)]
    return rows_of(spark, "exp_baseline_trees", found)


def exp_memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines kept for forgetting (nodes, slots, ledger) against those of a plain model (nodes)."""
    train, _, loss = split(spark, sf_dir, "sales8_cls")
    model = boost.learn(train, replace(MANY, loss=loss))
    slots = sum(len(v.slots) for v in model.nodes.values())
    sizes = {"nodes": len(model.nodes), "slots": slots, "ledger": model.ledger.count(), "rows": model.rows}
    return rows_of(spark, "exp_memory", [("sales8_cls", "robust", "M", k, v) for k, v in sizes.items()])


def exp_expected_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest difference of the expected gain and the mean of 100 random deletions, over the gain, on four features."""
    train, _, _ = split(spark, sf_dir, "sales8_reg", 5)
    rows = cut(train.select("id", (-F.col("y")).alias("g"), F.lit(1.0).alias("h"), F.posexplode(F.slice("codes", 1, 4)).alias("f", "lo")))
    bins = rows.groupBy("f", "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum(F.col("g") * F.col("g")).alias("g2"))
    exact = theory.expected_gain(theory.sides(bins, ["f"]), ["f"], 0.1)
    both = theory.monte_carlo(rows, ["f"], 0.1, 100).join(exact, ["f", "s"])
    best = both.groupBy("f").agg(F.max_by(F.abs(F.col("mean") - F.col("expected")) / F.col("phi"), "phi").alias("d")).orderBy("f").collect()
    return rows_of(spark, "exp_expected_gain", [("sales8_reg", f"f={r.f}", "root", "relative_difference", r.d) for r in best])


def exp_time(spark: SparkSession, sf_dir: str, workloads: Sequence[str] = FIVE, ratios: Sequence[float] = (0.001, 0.01), trees: int = 10, depth: int = 5) -> DataFrame:
    """Seconds of robust training, of removal, and of retraining by the plain booster and the library's, and the speed-ups."""
    found = []
    for workload in workloads:
        bits = BITS.get(workload, 8)
        train, _, loss = packed_split(spark, sf_dir, workload, bits)
        params, plain = Params(loss=loss, trees=trees, depth=depth, bits=bits), Params.plain(loss=loss, trees=trees, depth=depth, bits=bits)
        model, took = learned(train, params, 1)
        held: dict[str, boost.Model] = {}
        for ratio in ratios:
            ids, at_ids = packed.stored(requests.random_ids(train, ratio))
            left, at_left = packed.stored(packed.matched(train, ids, "left_anti"))
            removed = metrics.timed(lambda: held.update(M=model, M_d=unlearn.unlearn(model, ids)))  # noqa: B023
            _drop_rows(spark, held)
            again = {"plain": metrics.timed(lambda: held.update(plain=boost.learn(left, plain)))}  # noqa: B023
            again["library"] = metrics.timed(lambda: retrained_by_library(left, bits, loss, trees, depth))  # noqa: B023
            for folder in (at_ids, at_left):
                packed.dropped(spark, folder)
            lines = [("robust", "train_seconds", took), ("robust", "remove_seconds", removed)]
            lines += [line for kind, s in again.items() for line in ((kind, "retrain_seconds", s), (kind, "speed_up", s / removed))]
            found += [(workload, f"ratio={ratio}", *line) for line in lines]
        _drop_sides(spark, train)
    for kind in ("plain", "library"):
        speed = [r[4] for r in found if r[2:4] == (kind, "speed_up")]
        found.append(("all", "", kind, "speed_up_geomean", float(np.exp(np.mean(np.log(speed))))))
    return rows_of(spark, "exp_time", found)


def retrained_by_library(left: DataFrame, bits: int, loss: str, trees: int, depth: int) -> None:
    baselines.fitted(packed.unpacked(left, bits), "boosted", loss, trees, depth)


def exp_delta_gain(spark: SparkSession, sf_dir: str, ratios: Sequence[float] = (0.02, 0.04, 0.06, 0.08, 0.1), draws: int = 20) -> DataFrame:
    """How much of the best candidate's gain random deletions take, for one feature: measured, expected, and by the constant slope."""
    train, _, _ = split(spark, sf_dir, "sales8_reg", 5)
    rows = cut(train.select(F.lit(1).alias("node"), "id", (-F.col("y")).alias("g"), F.lit(1.0).alias("h"), F.get("codes", F.lit(1)).alias("lo")))
    bins = rows.groupBy("node", "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum(F.col("g") * F.col("g")).alias("g2"))
    both = cut(theory.sides(bins, ["node"]))
    slope = theory.zeta(both, ["node"]).select("s", "phi", (F.col("alpha") * sum_of(bins, "n")).alias("slope"))
    found = []
    for ratio in ratios:
        expected = theory.expected_gain(both, ["node"], ratio).select("s", "expected")
        r = theory.monte_carlo(rows, ["node"], ratio, draws).join(expected, "s").join(slope, "s").orderBy(F.desc("phi"), "s").first()
        found += [("sales8_reg", f"ratio={ratio}", k, "lost_share", float(v / r.phi)) for k, v in (("measured", r.phi - r["mean"]), ("expected", r.phi - r.expected), ("slope", -r.slope * ratio))]
    return rows_of(spark, "exp_delta_gain", found)


def sum_of(df: DataFrame, column: str) -> float:
    return df.agg(F.sum(column)).first()[0]


QUERIES = {
    "exp_time": exp_time, "exp_delta_gain": exp_delta_gain,
    "exp_zeta": exp_zeta, "exp_bin_sizes": exp_bin_sizes, "exp_accuracy": exp_accuracy, "exp_baseline_trees": exp_baseline_trees, "exp_memory": exp_memory, "exp_expected_gain": exp_expected_gain,
    "exp_single_cls": sweep("exp_single_cls", "sales8_cls", {"single": ONE}, (0.001, 0.01)),
    "exp_single_reg": sweep("exp_single_reg", "sales8_reg", {"single": ONE}, (0.01,)),
    "exp_single_wide": sweep("exp_single_wide", "sales54_cls", {"single": replace(ONE, depth=2)}, (0.01,), runs=2),
    "exp_single_wide_reg": sweep("exp_single_wide_reg", "sales90_reg", {"single": replace(ONE, depth=2)}, (0.01,), runs=2),
    "exp_multi": sweep("exp_multi", FIVE, {"many": WHOLE}, (0.001, 0.01), REPLICAS, INTERVALS),
    "exp_delete_rate": sweep("exp_delete_rate", "sales8_cls", {"many": WHOLE}, (0.001, 0.01, 0.05, 0.1, 0.2, 0.4), REPLICAS, INTERVALS),
    "exp_ablate_bagging": sweep("exp_ablate_bagging", "sales8_cls", {f"parts={x}": replace(MANY, parts=x) for x in (1, 2)}, runs=3),
    "exp_ablate_trees": sweep("exp_ablate_trees", "sales8_cls", {f"trees={x}": replace(MANY, trees=x) for x in (1, 3)}, runs=3),
    "exp_ablate_binsize": sweep("exp_ablate_binsize", "sales8_cls", {f"share={x}": replace(ONE, depth=2, bin_share=x) for x in (16, 256)}, runs=3),
    "exp_ablate_lambda": sweep("exp_ablate_lambda", "sales8_cls", {f"lambda={x}": replace(ONE, depth=2, lam=x) for x in (0.0, 10.0)}, runs=3),
    "exp_ablate_quant": sweep("exp_ablate_quant", ("sales8_cls", "sales8_reg"), {f"intervals={x}": replace(WHOLE, intervals=x) for x in (None, 32, 16, 8, 4)}, (0.01,), REPLICAS, INTERVALS),
    "exp_ablate_structure": sweep("exp_ablate_structure", "sales8_cls", {"base": WHOLE, "k=0": replace(WHOLE, k=0), "delta=-1": replace(WHOLE, delta=-1.0)}, (0.01,), REPLICAS, INTERVALS, {"collapse_small": Deletion(collapse_small=True), "correlated": Deletion(along=PRICE)}),
}
