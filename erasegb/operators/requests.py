"""Deletion requests: from users to instances, what remains, and the audit of what was asked."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from erasegb.functions.draws import uniform


def cascade(users: DataFrame, orders: DataFrame, lines: DataFrame) -> DataFrame:
    """user_id and id of every line of every order of the users; equi-joins that AQE sizes, nothing is collected."""
    asked = users.select("user_id").distinct()
    owned = orders.select("o_orderkey", F.col("o_custkey").alias("user_id")).join(asked, "user_id")
    return lines.select("id", F.col("l_orderkey").alias("o_orderkey")).join(owned, "o_orderkey").select("user_id", "id")


def remained(df: DataFrame, ids: DataFrame) -> DataFrame:
    return df.join(ids.select("id"), "id", "left_anti")


def random_ids(df: DataFrame, ratio: float, salt: str = "del") -> DataFrame:
    return df.where(uniform(F.col("id"), salt) < ratio).select("id")


def by_range(df: DataFrame, column: str, share: float) -> DataFrame:
    """ids of the rows above the (1 - share) quantile of a column: a deletion that is correlated with a feature."""
    bar = df.agg(F.percentile(column, 1.0 - share).alias("bar"))
    return df.crossJoin(F.broadcast(bar)).where(F.col(column) > F.col("bar")).select("id")  # one line


def audit(requests: DataFrame) -> DataFrame:
    """user_id, first_ts, requests: repeated requests of a user are one obligation."""
    return requests.groupBy("user_id").agg(F.min("ts").alias("first_ts"), F.count(F.lit(1)).alias("requests"))
