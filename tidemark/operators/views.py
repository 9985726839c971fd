"""Views over several tables with a bounded number of rows for each contributor."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def bounded_view(df: DataFrame, key: str, cap: int, mode: str = "truncate", order: list[str] | None = None) -> DataFrame:
    """df with at most `cap` rows of each key: the first in `order` (truncate), or none of keys that have more (drop).

    A hot key moves no more than `cap` rows from each task: the optimizer limits groups before the exchange where a row number is compared with
    a constant (up to spark.sql.optimizer.windowGroupLimitThreshold). Heavy keys of `drop` are counted before their exchange.
    """
    if mode == "truncate":
        at = F.row_number().over(Window.partitionBy(key).orderBy(*(order or [key])))
        return df.withColumn("_at", at).where(F.col("_at") <= cap).drop("_at")
    if mode == "drop":
        heavy = df.groupBy(key).count().where(F.col("count") > cap).select(key)
        return df.join(heavy, key, "left_anti")
    raise ValueError(mode)


def sensitivity(cap: int) -> int:
    """Rows of the view that one contributor moves: noise must be scaled by it for contributor-level loss."""
    return cap


def customer_lines(customer: DataFrame, orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """customer with orders and lines: c_custkey, o_orderkey, l_linenumber, l_extendedprice and what orders lines totally."""
    co = customer.select("c_custkey", "c_nationkey").join(orders.select("o_orderkey", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"))
    return co.join(lineitem.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey")).drop("o_custkey", "l_orderkey")
