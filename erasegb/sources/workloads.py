"""Workloads on the given tables: instance ids, features with frozen ranges, labels, splits and deletions."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from erasegb.functions.draws import cell_code, uniform


@dataclass(frozen=True)
class Feature:
    name: str
    low: float
    high: float


#: The eight attributes of the sales workload, with frozen ranges.
SALES8 = (
    Feature("l_quantity", 0, 64), Feature("l_extendedprice", 0, 131072), Feature("l_discount", 0, 0.128), Feature("l_tax", 0, 0.128),
    Feature("lag_days", -4096, 4096), Feature("p_retailprice", 872, 1128), Feature("p_size", 0, 64), Feature("s_acctbal", -1024, 15360),
)
#: Fixed values of the given tables' categories.
BRANDS = tuple(f"Brand#{i}{j}" for i in range(1, 6) for j in range(1, 6))
INSTANCE = "concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(round(l_extendedprice * 100) as bigint))"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its instance id; columns are pruned by what is used."""
    return table(spark, sf_dir, "lineitem").withColumn("id", F.expr(INSTANCE))


#: Lines of a slice, and most slices: each reads lineitem and orders once more, so their number is bounded.
SLICE_LINES, SLICES = 4_000_000, 8


def of_slice(df: DataFrame, key: str, part: tuple[int, int] | None) -> DataFrame:
    """The rows whose order is in the slice (number, of how many); all without one."""
    return df if part is None else df.where(F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(part[1])) == part[0])


def net() -> Column:
    return F.col("l_extendedprice") * (F.lit(1.0) - F.col("l_discount")) * (F.lit(1.0) + F.col("l_tax"))


#: Values (rows x columns) up to which a dimension is broadcast, some 15 MB as a hash table; a larger one is joined by a shuffle.
DIMENSION_VALUES = 1_000_000


def dimension(df: DataFrame) -> DataFrame:
    """``df``, marked for a broadcast if it is small: each join by a shuffle writes all lines to disk once more."""
    return F.broadcast(df) if df.count() * len(df.columns) <= DIMENSION_VALUES else df


def sales(spark: SparkSession, sf_dir: str, kinds: bool = True, part: tuple[int, int] | None = None) -> DataFrame:
    """lineitem with its order, part (``kinds``: with its brand and type too) and supplier."""
    orders = of_slice(table(spark, sf_dir, "orders"), "o_orderkey", part).select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus", "o_totalprice")
    parts = table(spark, sf_dir, "part").select("p_partkey", *(["p_brand", "p_type"] if kinds else []), "p_size", "p_retailprice")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey")
    joined = of_slice(table(spark, sf_dir, "lineitem"), "l_orderkey", part).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(dimension(parts), F.col("l_partkey") == F.col("p_partkey")).join(dimension(supplier), F.col("l_suppkey") == F.col("s_suppkey"))
    # The id is made after the joins, so that no shuffle carries it.
    return joined.withColumn("id", F.expr(INSTANCE)).withColumn("lag_days", F.datediff("l_shipdate", "o_orderdate").cast("double"))


def encode(df: DataFrame, features: tuple[Feature, ...], bits: int) -> DataFrame:
    """id, y and the cell codes of the features; a boolean one is 1 or 0, whose two cells are known beforehand."""
    cells = 1 << bits
    flags = {c.name for c in df.schema if isinstance(c.dataType, BooleanType)}
    place = lambda f, v: max(0, min(cells - 1, math.floor((v - f.low) / (f.high - f.low) * cells)))
    code = lambda f: F.when(F.col(f.name).isNull(), 0).when(F.col(f.name), place(f, 1.0)).otherwise(place(f, 0.0)) if f.name in flags else cell_code(F.col(f.name).cast("double"), f.low, f.high, bits)
    return df.select("id", "y", F.array(*map(code, features)).alias("codes"))


def flipped(label: Column, rate: float) -> Column:
    """The 0/1 label, turned over for the given share of the instances."""
    return F.when(uniform(F.col("id"), "flip") < rate, F.lit(1.0) - label).otherwise(label)


def sales8_cls(spark: SparkSession, sf_dir: str, bits: int = 8, part: tuple[int, int] | None = None) -> DataFrame:
    """Does a line's net charge exceed 52,000? One label in twenty is turned over."""
    return encode(sales(spark, sf_dir, kinds=False, part=part).withColumn("y", flipped((net() > 52000).cast("double"), 0.05)), SALES8, bits)


def sales8_reg(spark: SparkSession, sf_dir: str, bits: int = 8, part: tuple[int, int] | None = None) -> DataFrame:
    """The net charge, scaled, with noise."""
    noise = F.lit(0.05) * (uniform(F.col("id"), "noise") - 0.5)
    return encode(sales(spark, sf_dir, kinds=False, part=part).withColumn("y", net() / 115000.0 + noise), SALES8, bits)


def _wide(spark: SparkSession, sf_dir: str, part: tuple[int, int] | None = None) -> tuple[DataFrame, tuple[Feature, ...]]:
    """Sales with customers, and 54 features: 49 flags of categories and five numbers."""
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_acctbal", "c_nationkey")
    df = sales(spark, sf_dir, part=part).join(dimension(customer), F.col("o_custkey") == F.col("c_custkey"))
    kinds = {
        "p_brand": BRANDS, "p_type": ("STANDARD", "SMALL", "MEDIUM", "LARGE", "ECONOMY", "PROMO"),
        "c_mktsegment": ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"), "o_orderpriority": ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"),
        "o_orderstatus": ("F", "O", "P"), "l_returnflag": ("A", "N", "R"), "l_linestatus": ("F", "O"),
    }
    flags = {f"is_{c}_{i}": F.col(c) == v for c, values in kinds.items() for i, v in enumerate(values)}
    return df.withColumns(flags), tuple(Feature(n, 0, 2) for n in flags) + SALES8[:5]


def _promoted() -> Column:
    return F.col("p_type").isin("PROMO", "SMALL").cast("double")


def sales54_cls(spark: SparkSession, sf_dir: str, bits: int = 8, part: tuple[int, int] | None = None) -> DataFrame:
    df, features = _wide(spark, sf_dir, part)
    urgent = (F.col("l_quantity") > 25) & F.substring("o_orderpriority", 1, 1).isin("1", "2")
    value = 1.2 * (net() > 52000).cast("double") + 0.8 * _promoted() - 0.7 * (F.col("c_mktsegment") == "BUILDING").cast("double") + 0.6 * urgent.cast("double")
    return encode(df.withColumn("y", flipped((value > 1.0).cast("double"), 0.1)), features, bits)


def sales90_reg(spark: SparkSession, sf_dir: str, bits: int = 8, part: tuple[int, int] | None = None) -> DataFrame:
    """The 54 features and 36 numbers of dates, products of columns, keys of places and sums by order, as frozen when learned."""
    df, features = _wide(spark, sf_dir, part)
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    for side in "cs":
        n = nation.select(F.col("n_nationkey").alias(f"{side}_nationkey"), F.col("n_regionkey").cast("double").alias(f"{side}_region"))
        df = df.join(F.broadcast(n), f"{side}_nationkey")  # nations: a fixed 25 rows
    sums = of_slice(lines(spark, sf_dir), "l_orderkey", part).groupBy("l_orderkey").agg(F.count(F.lit(1)).cast("double").alias("o_lines"), F.sum("l_quantity").alias("o_quantity"), F.avg("l_discount").alias("o_discount"), F.max("l_extendedprice").alias("o_top"))
    df = df.join(sums, "l_orderkey").withColumn("below_top", F.col("l_extendedprice") / F.col("o_top"))
    more: dict[str, tuple[Column, float, float]] = {c: (F.col(c), lo, hi) for c, lo, hi in (("p_size", 0, 64), ("p_retailprice", 872, 1128), ("s_acctbal", -1024, 15360), ("c_acctbal", -1024, 15360), ("o_totalprice", 0, 524288), ("l_linenumber", 0, 8), ("c_nationkey", 0, 32), ("s_nationkey", 0, 32), ("c_region", 0, 8), ("s_region", 0, 8), ("o_lines", 0, 64), ("o_quantity", 0, 2048), ("o_discount", 0, 0.128), ("o_top", 0, 131072), ("below_top", 0, 1.024))}
    for c in ("o_orderdate", "l_shipdate"):
        more |= {f"{c}_{n}": (f(c).cast("double"), lo, hi) for n, f, lo, hi in (("year", F.year, 1990, 2006), ("quarter", F.quarter, 0, 8), ("month", F.month, 0, 16), ("day", F.dayofmonth, 0, 32), ("weekday", F.dayofweek, 0, 8), ("yearday", F.dayofyear, 0, 512))}
    price, quantity, discount, tax = (F.col(c) for c in ("l_extendedprice", "l_quantity", "l_discount", "l_tax"))
    more |= {"price_discount": (price * discount, 0, 16384), "price_tax": (price * tax, 0, 16384), "price_unit": (price / F.greatest(quantity, F.lit(1.0)), 0, 131072), "quantity_discount": (quantity * discount, 0, 8), "quantity_tax": (quantity * tax, 0, 8), "discount_tax": (discount * tax, 0, 0.016), "price_log": (F.log1p(price), 0, 16), "price_root": (F.sqrt(price), 0, 512), "same_nation": ((F.col("c_nationkey") == F.col("s_nationkey")).cast("double"), 0, 2)}
    features += tuple(Feature(f"m_{n}", lo, hi) for n, (_, lo, hi) in more.items())
    df = df.withColumns({f"m_{n}": c.cast("double") for n, (c, _, _) in more.items()})
    noise = F.lit(0.05) * (uniform(F.col("id"), "noise") - 0.5)
    value = 0.6 * net() / 115000.0 + 0.2 * F.col("l_quantity") / 50.0 + 0.1 * _promoted() + 0.1 * (F.year("o_orderdate") - 1995) / 6.0
    return encode(df.withColumn("y", value + noise), features, bits)


def text5000_cls(spark: SparkSession, sf_dir: str, bits: int = 4, width: int = 5000) -> DataFrame:
    """Natural label ``quality`` from counts of hashed tokens; sparse counts become one array for the dense path."""
    words = F.explode(F.split(F.lower("text"), r"\s+")).alias("w")
    rows = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").where("quality is not null"), "doc_id")
    bucket = F.pmod(F.conv(F.substring(F.md5("w"), 1, 8), 16, 10).cast("long"), F.lit(width)).cast("int")
    counts = rows.select("doc_id", "quality", words).where("w != ''").groupBy("doc_id", "quality", bucket.alias("f")).agg(F.count(F.lit(1)).alias("v"))
    grouped = counts.groupBy("doc_id", "quality").agg(F.map_from_entries(F.collect_list(F.struct("f", "v"))).alias("m"))
    codes = F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.least(F.coalesce(F.try_element_at("m", i), F.lit(0).cast("long")), F.lit((1 << bits) - 1)).cast("int"))
    return grouped.select(F.col("doc_id").cast("string").alias("id"), F.col("quality").cast("double").alias("y"), codes.alias("codes"))


PART4 = (Feature("k", 0, 1024), Feature("p_size", 0, 64), Feature("brand", 0, 64), Feature("kind", 0, 8))


def part_reg(spark: SparkSession, sf_dir: str, bits: int = 8) -> DataFrame:
    """A natural, noiseless label: the retail price follows from the key."""
    df = table(spark, sf_dir, "part").select(
        F.col("p_partkey").cast("string").alias("id"), ((F.col("p_retailprice") - 900.0) / 100.0).alias("y"), (F.col("p_partkey") % 1000).cast("double").alias("k"), F.col("p_size"),
        F.regexp_extract("p_brand", r"(\d+)", 1).cast("double").alias("brand"), F.length("p_type").cast("double").alias("kind"),
    )
    return encode(df, PART4, bits)


def null_cls(spark: SparkSession, sf_dir: str, bits: int = 8) -> DataFrame:
    """A label that depends on nothing: the negative control."""
    df = lines(spark, sf_dir).withColumn("y", (F.col("l_returnflag") == "R").cast("double"))
    return encode(df, SALES8[:4], bits)


def vector64_cls(spark: SparkSession, sf_dir: str, bits: int = 8) -> DataFrame:
    """A planted hyperplane over embeddings."""
    e = lambda i: F.element_at("embedding", i)
    df = table(spark, sf_dir, "embeddings").withColumn("y", (e(1) + e(2) - e(3) + e(4) - e(5) + e(6) > 0).cast("double"))
    codes = F.transform("embedding", lambda v: cell_code(v.cast("double"), -1, 1, bits))
    return df.select(F.col("vec_id").cast("string").alias("id"), "y", codes.alias("codes"))


WORKLOADS = {
    "sales8_cls": (sales8_cls, "logistic", 0.1798), "sales54_cls": (sales54_cls, "logistic", 0.8), "text5000_cls": (text5000_cls, "logistic", 0.8571),
    "sales8_reg": (sales8_reg, "squared", 0.8), "sales90_reg": (sales90_reg, "squared", 0.8998), "part_reg": (part_reg, "squared", 0.8),
    "null_cls": (null_cls, "logistic", 0.8), "vector64_cls": (vector64_cls, "logistic", 0.8),
}

#: Bits of a code where they are not eight.
BITS = {"text5000_cls": 4}
#: Workloads that shuffle lines to join them.
JOINED = {"sales8_cls", "sales54_cls", "sales8_reg", "sales90_reg"}


def slices(spark: SparkSession, sf_dir: str, workload: str, bits: int = 8) -> Iterator[DataFrame]:
    """The rows of a workload in slices of whole orders, each made when it is asked for: what a slice's joins put on disk can go before the next."""
    make = WORKLOADS[workload][0]
    n = min(SLICES, -(-table(spark, sf_dir, "lineitem").count() // SLICE_LINES)) if workload in JOINED else 1
    if n <= 1:
        yield make(spark, sf_dir) if workload == "text5000_cls" else make(spark, sf_dir, bits)
        return
    for i in range(n):
        yield make(spark, sf_dir, bits, (i, n))


def is_train(share: float) -> Column:
    return uniform(F.col("id"), "split") < share


def random_deletion(df: DataFrame, ratio: float) -> DataFrame:
    """ids of a uniform deletion."""
    return df.where(uniform(F.col("id"), "del") < ratio).select("id")
