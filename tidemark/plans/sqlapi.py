"""SQL surface: views over a run's results, and table functions for nodes, covers and workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from tidemark.config import EngineConfig
from tidemark.functions import intervals as I


@udtf(returnType="lo: int, hi: int, level: int")
class TreeNodes:
    """tree_nodes(updates, branching)"""

    def eval(self, updates: int, branching: int):
        size, level = 1, 1
        while size <= updates:
            for hi in range(size, updates + 1, size):
                yield hi - size + 1, hi, level
            size, level = size * branching, level + 1


@udtf(returnType="lo: int, hi: int")
class Cover:
    """cover(c, branching)"""

    def eval(self, c: int, branching: int):
        yield from I.cover_nodes(c, branching)


@udtf(returnType="bin_lo: int, bin_hi: int")
class Ranges:
    """range_queries(m)"""

    def eval(self, m: int):
        for a in range(m):
            for b in range(a, m):
                yield a, b


def register(spark: SparkSession, cfg: EngineConfig, synopsis: DataFrame, index: DataFrame, prepared: DataFrame) -> None:
    synopsis.createOrReplaceTempView("synopsis")
    index.createOrReplaceTempView("bin_index")
    prepared.createOrReplaceTempView("prepared")
    register_functions(spark)


def register_functions(spark: SparkSession) -> None:
    for name, made in (("tree_nodes", TreeNodes), ("cover", Cover), ("range_bins", Ranges)):
        spark.udtf.register(name, made)


def ask(spark: SparkSession, low: int, high: int, c: int) -> DataFrame:
    """(answer) for bins low .. high after update c, from the registered views, as an analyst would write it."""
    return spark.sql("SELECT CAST(sum(est) AS BIGINT) AS answer FROM prepared WHERE c = :c AND bin BETWEEN :low AND :high", args={"c": c, "low": low, "high": high})
