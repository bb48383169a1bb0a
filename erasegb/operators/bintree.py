"""Deletion-stable dyadic bin-trees, and the data-dependent binnings they are compared with.

A column's cells form a fixed dyadic grid. A bin splits while it holds more than ``t`` rows; a bin is kept iff its parent holds
more than ``t`` and it is not empty. Pointers are implicit: the children of prefix p are 2p and 2p+1 one level down. Cells are
counted once (partial aggregation), all else works on at most 2^bits lines for each group, whatever the number of rows.
Deleting rows can only remove bins, and removal gives what a rebuild gives.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def cells(df: DataFrame, keys: Sequence[str], cell: str = "cell") -> DataFrame:
    """keys, cell and n."""
    return df.groupBy(*keys, cell).agg(F.count(F.lit(1)).alias("n"))


def prefixes(counted: DataFrame, keys: Sequence[str], bits: int, sums: Sequence[str] = ("n",)) -> DataFrame:
    """Every non-empty dyadic bin of every group: keys, depth, prefix and the sums."""
    at = counted.select(*keys, *sums, F.col("cell"), F.explode(F.sequence(F.lit(0), F.lit(bits))).alias("depth"))
    at = at.withColumn("prefix", F.expr(f"shiftright(cast(cell as bigint), {bits} - depth)"))
    return at.groupBy(*keys, "depth", "prefix").agg(*[F.sum(s).alias(s) for s in sums])


def pruned(bins: DataFrame, keys: Sequence[str], t: int) -> DataFrame:
    """The bins whose parent holds more than ``t`` rows, and each group's root; empty bins go."""
    parents = bins.select(*keys, (F.col("depth") + 1).alias("depth"), F.col("prefix").alias("up"), F.col("n").alias("parent_n"))
    joined = bins.withColumn("up", F.shiftright("prefix", 1)).join(parents, [*keys, "depth", "up"], "left")
    return joined.where((F.col("n") > 0) & ((F.col("depth") == 0) | (F.col("parent_n") > t))).drop("up", "parent_n")


def build(df: DataFrame, keys: Sequence[str], t: int, bits: int) -> DataFrame:
    """Nodes of the bin-tree: keys, depth, prefix, n."""
    return pruned(prefixes(cells(df, keys), keys, bits), keys, t)


def remove(nodes: DataFrame, deleted: DataFrame, keys: Sequence[str], t: int, bits: int) -> DataFrame:
    """The bin-tree after the deletion of rows, from its nodes and the deleted rows' cells alone."""
    lost = prefixes(cells(deleted, keys), keys, bits).withColumnRenamed("n", "lost")
    left = nodes.join(lost, [*keys, "depth", "prefix"], "left").select(*keys, "depth", "prefix", (F.col("n") - F.coalesce("lost", F.lit(0))).alias("n"))
    return pruned(left, keys, t)


def leaves(nodes: DataFrame, keys: Sequence[str], t: int, bits: int) -> DataFrame:
    """keys, lo, hi (cells, half open) and the sums of the leaf bins: those of at most ``t`` rows, or of one cell."""
    width = F.expr(f"shiftleft(1L, {bits} - depth)")
    rest = [c for c in nodes.columns if c not in (*keys, "depth", "prefix")]
    return nodes.where((F.col("n") <= t) | (F.col("depth") == bits)).select(*keys, (F.col("prefix") * width).alias("lo"), ((F.col("prefix") + 1) * width).alias("hi"), *rest)


def candidates(leaf_bins: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys and s: the lower end of each leaf bin but the first."""
    at = F.row_number().over(W.partitionBy(*keys).orderBy("lo"))
    return leaf_bins.withColumn("at", at).where("at > 1").select(*keys, F.col("lo").alias("s"))


def differences(a: DataFrame, b: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Bins that are in ``a`` and not in ``b``, with their counts."""
    cols = [*keys, "depth", "prefix", "n"]
    return a.select(*cols).exceptAll(b.select(*cols))


def equal_frequency(df: DataFrame, column: str, bins: int, exact: bool = True) -> DataFrame:
    """s: distinct inner quantiles of a column; by a sketch where exactness is not asked for."""
    ranks = [k / bins for k in range(1, bins)]
    found = F.percentile(column, F.lit(ranks)) if exact else F.percentile_approx(column, ranks, 10_000)
    return df.agg(found.alias("q")).select(F.explode("q").alias("s")).distinct()


def equal_width(df: DataFrame, keys: Sequence[str], bins: int, bits: int) -> DataFrame:
    """keys, bin, lo, hi, n of ``bins`` (a power of two) ranges of equal width."""
    width = (1 << bits) // bins
    at = F.floor(F.col("cell") / width).cast("long")
    return df.groupBy(*keys, at.alias("bin")).agg(F.count(F.lit(1)).alias("n")).select(*keys, "bin", (F.col("bin") * width).alias("lo"), ((F.col("bin") + 1) * width).alias("hi"), "n")


def every_value(df: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys and s: every cell that occurs, but the first."""
    seen = df.select(*keys, F.col("cell").alias("s")).distinct()
    return seen.withColumn("at", F.row_number().over(W.partitionBy(*keys).orderBy("s"))).where("at > 1").drop("at")


def binned(hist: DataFrame, keys: Sequence[str], t: int, bits: int, how: str = "dyadic", bins: int = 64) -> DataFrame:
    """Leaf bins with n, g and h from a histogram (keys, cell, n, g, h): dyadic, equal_width, equal_frequency or every."""
    sums = ("n", "g", "h")
    if how == "dyadic":
        return leaves(pruned(prefixes(hist, keys, bits, sums), keys, t), keys, t, bits)
    if how == "every":
        return hist.select(*keys, F.col("cell").cast("long").alias("lo"), (F.col("cell") + 1).cast("long").alias("hi"), *sums)
    if how == "equal_width":
        place = F.floor(F.col("cell") / ((1 << bits) // bins))
    else:
        line = W.partitionBy(*keys)
        place = F.floor((F.sum("n").over(line.orderBy("cell")) - F.col("n")) * F.lit(bins) / F.sum("n").over(line))
    spread = hist.withColumn("place", place)
    return spread.groupBy(*keys, "place").agg(F.min("cell").cast("long").alias("lo"), (F.max("cell") + 1).cast("long").alias("hi"), *[F.sum(s).alias(s) for s in sums]).drop("place")
