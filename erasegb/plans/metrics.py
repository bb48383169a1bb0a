"""Accuracy, forgetfulness and cost measures over tables of predictions (kind, run, id, score)."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def error_rate(df: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """1 - accuracy, scores cut at 0 (a probability of a half)."""
    return df.groupBy(*by).agg(F.avg(((F.col("score") > 0).cast("int") != F.col("y").cast("int")).cast("double")).alias("value"))


def rmse(df: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    return df.groupBy(*by).agg(F.sqrt(F.avg((F.col("score") - F.col("y")) * (F.col("score") - F.col("y")))).alias("value"))


def _binned(preds: DataFrame, beta: int, scope: str) -> DataFrame:
    """kind, id, bin, p: relative frequencies of each instance's scores over the replicas, on ``beta`` bins of one range."""
    keys = ["id"] if scope == "instance" else []
    ends = preds.groupBy(*keys).agg(F.min("score").alias("lo"), F.max("score").alias("hi"))
    joined = preds.join(ends, "id") if keys else preds.crossJoin(F.broadcast(ends))  # one line
    place = F.when(F.col("hi") > F.col("lo"), F.least(F.lit(beta - 1), F.floor((F.col("score") - F.col("lo")) / (F.col("hi") - F.col("lo")) * beta))).otherwise(0)
    counts = joined.groupBy("kind", "id", place.alias("bin")).agg(F.count(F.lit(1)).alias("c"))
    totals = preds.groupBy("kind", "id").agg(F.count(F.lit(1)).alias("runs"))
    return counts.join(totals, ["kind", "id"]).select("kind", "id", "bin", (F.col("c") / F.col("runs")).alias("p"))


def hellinger(preds: DataFrame, a: str, b: str, beta: int = 50, scope: str = "global", scale: str = "none") -> DataFrame:
    """id, h2: squared distance of the two kinds' distributions of predictions, by instance."""
    both = preds.where(F.col("kind").isin(a, b)).select("kind", "id", "score")
    bins = _binned(both, beta, scope)
    p = lambda k: F.sum(F.when(F.col("kind") == k, F.col("p")).otherwise(0.0))
    paired = bins.groupBy("id", "bin").agg(p(a).alias("pa"), p(b).alias("pb"))
    h2 = paired.groupBy("id").agg((F.lit(1.0) - F.sum(F.sqrt(F.col("pa") * F.col("pb")))).alias("h2"))
    if scale == "none":
        return h2
    mean = lambda k: F.avg(F.when(F.col("kind") == k, F.col("score")))
    shift = both.groupBy("id").agg(mean(a).alias("ea"), mean(b).alias("eb"))
    return h2.join(shift, "id").select("id", (F.col("h2") * (F.col("ea") - F.col("eb")) * (F.col("ea") - F.col("eb"))).alias("h2"))


def summary(df: DataFrame, value: str, by: Sequence[str] = ()) -> DataFrame:
    return df.groupBy(*by).agg(F.avg(value).alias("mean"), F.stddev_samp(value).alias("sd"))


def log_ratio(preds: DataFrame, a: str, b: str, beta: int = 50) -> DataFrame:
    """The empirical epsilon: the largest |ln(pa / pb)| over bins that both kinds fill."""
    bins = _binned(preds.where(F.col("kind").isin(a, b)), beta, "global")
    p = lambda k: F.max(F.when(F.col("kind") == k, F.col("p")))
    paired = bins.groupBy("id", "bin").agg(p(a).alias("pa"), p(b).alias("pb")).where("pa is not null and pb is not null")
    return paired.agg(F.max(F.abs(F.log(F.col("pa") / F.col("pb")))).alias("max_abs_ln"))


def hidden_difference(preds: DataFrame, a: str, b: str) -> DataFrame:
    """Predictions of equal class and unequal score: what accuracy does not show."""
    score = lambda k: F.max(F.when(F.col("kind") == k, F.col("score")))
    paired = preds.groupBy("id", "run").agg(score(a).alias("sa"), score(b).alias("sb")).where("sa is not null and sb is not null")
    same = (F.col("sa") > 0) == (F.col("sb") > 0)
    return paired.agg(F.count_if(same).alias("n_same_class"), F.count_if(same & (F.col("sa") != F.col("sb"))).alias("n_diff_score"))


def geometric_mean(df: DataFrame, value: Column, by: Sequence[str]) -> DataFrame:
    return df.groupBy(*by).agg(F.exp(F.avg(F.log(value))).alias("geomean"))


def timed(work: Callable[[], DataFrame | None]) -> float:
    """Wall seconds of a job; a DataFrame is run into the noop sink."""
    began = time.perf_counter()
    df = work()
    if isinstance(df, DataFrame):
        df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
