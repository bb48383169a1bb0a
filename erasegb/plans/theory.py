"""Expected gain under random deletion, as functions of a histogram: noise, stability and slope of every candidate.

Input of each: ``per`` (keys, s-ordered bins with n, g, h and g2 = sum of squared gradients, in real units).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.functions.draws import split_gain, uniform


def sides(bins: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys, s and the sums of both sides of each candidate: nl, gl, hl, ql (squares) and nr, gr, hr, qr."""
    line = W.partitionBy(*keys)
    before = line.orderBy("lo").rowsBetween(W.unboundedPreceding, -1)
    cols = (("n", "n"), ("g", "g"), ("h", "h"), ("q", "g2"))
    out = bins.withColumns({f"{a}l": F.sum(c).over(before) for a, c in cols} | {f"{a}t": F.sum(c).over(line) for a, c in cols}).where("nl is not null")
    return out.select(*keys, F.col("lo").alias("s"), *[F.col(f"{a}l") for a, _ in cols], *[(F.col(f"{a}t") - F.col(f"{a}l")).alias(f"{a}r") for a, _ in cols])


def gain_after(bins: DataFrame, deleted: DataFrame, keys: Sequence[str], lam: float = 0.0, half: bool = True) -> DataFrame:
    """keys, s, phi0, phi1: gains before and after the deletion of the rows counted in ``deleted`` (keys, lo, n, g, h)."""
    lost = deleted.select(*keys, "lo", F.col("g").alias("dg"), F.col("h").alias("dh"))
    joined = bins.join(lost, [*keys, "lo"], "left").na.fill(0, ["dg", "dh"])
    line = W.partitionBy(*keys)
    before = line.orderBy("lo").rowsBetween(W.unboundedPreceding, -1)
    sums = {f"{c}{a}": F.sum(c).over(w) for c in ("g", "h", "dg", "dh") for a, w in (("l", before), ("t", line))}
    at = joined.withColumns(sums).where("hl is not null")
    col = F.col
    return at.select(
        *keys, col("lo").alias("s"), split_gain(col("gl"), col("hl"), col("gt"), col("ht"), lam, 0.0, half).alias("phi0"),
        split_gain(col("gl") - col("dgl"), col("hl") - col("dhl"), col("gt") - col("dgt"), col("ht") - col("dht"), lam, 0.0, half).alias("phi1"),
    )


def argmax_shift(curves: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys, s_old, s_new, steps: by how many candidates the best threshold moves."""
    at = curves.withColumn("at", F.row_number().over(W.partitionBy(*keys).orderBy("s")))
    best = lambda c: F.max_by(F.struct("s", "at"), F.struct(F.coalesce(c, F.lit(-1e300)), -F.col("s")))
    top = at.groupBy(*keys).agg(best(F.col("phi0")).alias("o"), best(F.col("phi1")).alias("w"))
    return top.select(*keys, F.col("o.s").alias("s_old"), F.col("w.s").alias("s_new"), F.abs(F.col("w.at") - F.col("o.at")).cast("long").alias("steps"))


def deleted_moments(v_sum: Column, v_squares: Column, n: Column, n_d: float) -> tuple[Column, Column]:
    """Mean and second moment of the sum of n_d values drawn with replacement from n values."""
    return n_d * v_sum / n, n_d * v_squares / n + n_d * (n_d - 1.0) * (v_sum / n) * (v_sum / n)


def ratio_mean(ex: Column, ey: Column, vary: Column, covxy: Column) -> tuple[Column, Column]:
    """E[X / Y] to second order, and the size of the second-order term."""
    term = ex * vary / (ey * ey * ey) - covxy / (ey * ey)
    return ex / ey + term, F.abs(term)


def expected_gain(both: DataFrame, keys: Sequence[str], ratio: float, lam: float = 0.0) -> DataFrame:
    """keys, s, phi (gain without the half), expected: the mean gain after a share ``ratio`` of the node's rows is deleted.

    Each side keeps (1 - ratio) of its sums in the mean; the squared sum gains the variance of what is deleted: the second
    moment of ``deleted_moments``, whose last term takes ratio / n of the squared sum off, n being the rows of the node.
    """
    keep = 1.0 - ratio
    rows = F.col("nl") + F.col("nr")

    def side(a: str) -> Column:
        return ((keep * keep - ratio / rows) * F.col(f"g{a}") * F.col(f"g{a}") + ratio * F.col(f"q{a}")) / (keep * F.col(f"h{a}") + lam)

    whole = both.withColumns({f"{c}t": F.col(f"{c}l") + F.col(f"{c}r") for c in "nghq"})
    phi = split_gain(F.col("gl"), F.col("hl"), F.col("gt"), F.col("ht"), lam, 0.0, False)
    return whole.select(*keys, "s", phi.alias("phi"), (side("l") + side("r") - side("t")).alias("expected"))


def zeta(both: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys, s, zeta: noise over gain; small values mean that a deletion of share r lowers the gain by about r of itself."""
    c = F.col
    noise = c("ql") / c("hl") + c("qr") / c("hr") - (c("ql") + c("qr")) / (c("hl") + c("hr"))
    phi = split_gain(c("gl"), c("hl"), c("gl") + c("gr"), c("hl") + c("hr"), 0.0, 0.0, False)
    return both.select(*keys, "s", phi.alias("phi"), noise.alias("noise"), (noise / F.when(phi != 0, phi)).alias("zeta"), (-(phi - noise) / (c("nl") + c("nr"))).alias("alpha"))


def monte_carlo(rows: DataFrame, keys: Sequence[str], ratio: float, reps: int, lam: float = 0.0, fast: bool = True) -> DataFrame:
    """keys, s, mean and deviation of the gain over ``reps`` random deletions of rows (keys, id, lo, g, h).

    Replicas multiply the rows by a parameter and are aggregated in part at once, so what moves is bins, not rows.
    """
    spark = rows.sparkSession
    many = rows.crossJoin(F.broadcast(spark.range(reps).select(F.col("id").cast("int").alias("rep"))))
    left = many.where(uniform(F.concat_ws("/", "id", "rep"), "mc", fast=fast) >= ratio)
    bins = left.groupBy(*keys, "rep", "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum(F.col("g") * F.col("g")).alias("g2"))
    gains = sides(bins, [*keys, "rep"]).select(*keys, "rep", "s", split_gain(F.col("gl"), F.col("hl"), F.col("gl") + F.col("gr"), F.col("hl") + F.col("hr"), lam, 0.0, False).alias("gain"))
    return gains.groupBy(*keys, "s").agg(F.avg("gain").alias("mean"), F.stddev_samp("gain").alias("sd"), F.count(F.lit(1)).alias("reps"))
