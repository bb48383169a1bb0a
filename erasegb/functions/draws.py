"""Column functions of the learner: stateless draws, cell codes, rounding, gains, leaf weights and losses.

All are expressions of built-in functions, so they stay inside whole-stage code generation. Draws are functions of (salt, id),
never of the partition or of row order, so they survive deletions and recomputation.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(key: Column, salt: Column | str, fast: bool = False) -> Column:
    """In [0, 1): the first 32 bits of md5(salt:key), or of xxhash64 where equality with other engines is not needed."""
    salt = F.lit(salt) if isinstance(salt, str) else salt
    if fast:
        return F.shiftrightunsigned(F.xxhash64(salt, key), 32) / F.lit(4294967296.0)
    return F.conv(F.substring(F.md5(F.concat(salt.cast("string"), F.lit(":"), key.cast("string"))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def cell_code(value: Column, low: float, high: float, bits: int) -> Column:
    """The dyadic cell of a value: a range that is frozen when the model is learned; values outside take the end cells.

    A null, or a value that is no number, takes the lowest cell.
    """
    cells = 1 << bits
    value = F.when(value.isNull() | F.isnan(value.cast("double")), F.lit(float(low))).otherwise(value)
    place = F.floor((value - F.lit(float(low))) / F.lit(float(high - low)) * F.lit(float(cells)))
    return F.greatest(F.lit(0), F.least(F.lit(cells - 1), place)).cast("int")


def random_round(x: Column, u: Column) -> Column:
    """floor(x), or the next whole number with the probability of the fraction: unbiased."""
    return (F.floor(x) + F.when(u < x - F.floor(x), 1).otherwise(0)).cast("long")


def split_gain(gl: Column, hl: Column, g: Column, h: Column, lam: float = 0.0, gamma: float = 0.0, half: bool = True) -> Column:
    """Objective reduction of a split with left sums gl, hl and node sums g, h; null where a side has no weight."""
    score = lambda a, b: a * a / F.when(b + F.lit(lam) > 0, b + F.lit(lam))
    return F.lit(0.5 if half else 1.0) * (score(gl, hl) + score(g - gl, h - hl) - score(g, h)) - F.lit(gamma if half else 2 * gamma)


def leaf_weight(g: Column, h: Column, lam: float = 0.0) -> Column:
    return F.when(h + F.lit(lam) > 0, -g / (h + F.lit(lam))).otherwise(F.lit(0.0))


def gradients(loss: str, y: Column, score: Column) -> tuple[Column, Column]:
    """First and second derivative of the loss at the score."""
    if loss == "squared":
        return score - y, F.lit(1.0)
    p = F.lit(1.0) / (F.lit(1.0) + F.exp(-score))
    return p - y, p * (F.lit(1.0) - p)


def loss_value(loss: str, y: Column, score: Column) -> Column:
    if loss == "squared":
        return F.lit(0.5) * (y - score) * (y - score)
    return F.log1p(F.exp(score)) - y * score


def steps(loss: str, intervals: int | None, label_range: float = 1.0) -> tuple[float, float]:
    """Widths of the intervals of gradients and second derivatives; their ranges come from the loss, never from the rows."""
    if intervals is None:
        return 2.0**-20, 1.0 if loss == "squared" else 2.0**-20
    return (2.0 * label_range / intervals, 1.0) if loss == "squared" else (2.0 / intervals, 0.25 / intervals)
