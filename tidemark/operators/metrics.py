"""Accuracy and cost: errors against exact answers, rows and comparators under secure computation, theory beside them."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.intervals import cover_nodes, root_level
from tidemark.functions.noise import boosted_share

#: Cost of one comparator relative to plain work, by back-end (order of magnitude only; nothing cryptographic runs).
COST_MODELS = {"two_party": 1000.0, "enclave": 2.0, "he": 100_000.0}


def count_error(answers: DataFrame, by: list[str] = ["c"]) -> DataFrame:  # noqa: B006
    """(by..., queries, abs_error): summed absolute errors of (.., answer, exact); the mean is abs_error / queries."""
    return answers.groupBy(*by).agg(F.count("*").alias("queries"), F.sum(F.abs(F.col("answer") - F.col("exact"))).cast("long").alias("abs_error"))


def record_error(fetched: DataFrame, exact: DataFrame, reals: str = "own") -> DataFrame:
    """(c, queries, abs_error) of fetched (c, query_id, own) against (c, query_id, exact)."""
    return count_error(fetched.select("c", "query_id", F.col(reals).alias("answer")).join(exact.select("c", "query_id", "exact"), ["c", "query_id"]))


def error_profile(answers: DataFrame, by: list[str] = ["c"]) -> DataFrame:  # noqa: B006
    """(by..., signed, worst, median): signed sum, largest and median absolute error."""
    off = F.col("answer") - F.col("exact")
    return answers.groupBy(*by).agg(F.sum(off).cast("long").alias("signed"), F.max(F.abs(off)).cast("long").alias("worst"), F.percentile(F.abs(off).cast("double"), 0.5).alias("median"))


def relative_error(answers: DataFrame, by: list[str] = ["c"]) -> DataFrame:  # noqa: B006
    return answers.where("exact > 0").groupBy(*by).agg(F.round(F.avg(F.abs(F.col("answer") - F.col("exact")) / F.col("exact")), 6).alias("relative"))


def comparators(n: Column) -> Column:
    """Comparators of a bitonic sort of n rows padded to 2 ** q: n / 4 * q * (q + 1)."""
    q = F.greatest(F.lit(0), F.ceil(F.log2(F.greatest(n, F.lit(1)).cast("double")))).cast("long")
    size = F.pow(F.lit(2), q).cast("long")
    return F.floor(size * q * (q + 1) / 4).cast("long")


def comparator_count(n: int) -> int:
    q = max(0, (n - 1).bit_length())
    return 2**q * q * (q + 1) // 4


def secure_cost(costs: DataFrame, m: int, model: str = "two_party") -> DataFrame:
    """costs with comparators of the two sorts and the scan of each update, and their weight under a back-end."""
    n = F.col("secure_rows") + m
    work = 2 * comparators(n) + n
    return costs.select("update_no", "secure_rows", comparators(n).alias("comparators"), work.alias("work"), (work * F.lit(COST_MODELS[model])).alias("weighted"))


def query_cost(scan: DataFrame, fetched: DataFrame, model: str = "two_party") -> DataFrame:
    """(c, scan_work, prepared_rows, ratio): work of one query by the scan and from prepared stores.

    scan: (c, rows, comparators), under secure computation, weighted by the back-end's cost of a step; fetched: (c, query_id, rows), which both servers
    read in the plain, so that their cost is the mean rows of a query.
    """
    plain = fetched.groupBy("c").agg(F.sum("rows").alias("rows"), F.count("*").alias("queries"))
    work = (F.col("comparators") + F.col("scan_rows")).cast("double") * F.lit(COST_MODELS[model])
    met = scan.withColumnRenamed("rows", "scan_rows").join(plain, "c").withColumn("scan_work", work).withColumn("prepared_rows", F.round(F.col("rows") / F.col("queries"), 4))
    return met.select("c", "scan_work", "prepared_rows", F.round(F.col("scan_work") * F.col("queries") / F.greatest(F.col("rows"), F.lit(1)), 4).alias("ratio"))


def padding_profile(segments: DataFrame, live: DataFrame) -> DataFrame:
    """(c, reals, dummies) in the live stores after each update."""
    met = segments.join(live.select("c", F.col("lo").cast("int"), F.col("hi").cast("int")), ["lo", "hi"])
    kind = lambda real: F.coalesce(F.sum(F.when(F.col("is_real") == real, F.col("n"))), F.lit(0)).cast("long")
    return met.groupBy("c").agg(kind(True).alias("reals"), kind(False).alias("dummies"))


def layout_gap(segments: DataFrame, index: DataFrame) -> DataFrame:
    """(lo, hi, gap): rows of a store in each bin against the bin's range in the synopsis index, summed over bins."""
    have = segments.groupBy("lo", "hi", F.col("index_bin").alias("bin")).agg(F.sum("n").alias("rows"))
    met = index.select(F.col("lo").cast("int"), F.col("hi").cast("int"), "bin", "n").join(have, ["lo", "hi", "bin"], "left")
    return met.groupBy("lo", "hi").agg(F.sum(F.abs(F.coalesce("rows", F.lit(0)) - F.col("n"))).cast("long").alias("gap"))


def storage_profile(segments: DataFrame, row_bytes: int) -> DataFrame:
    """(lo, hi, runs, rows, bytes) of each store."""
    return segments.groupBy("lo", "hi").agg(F.count("*").alias("runs"), F.sum("n").alias("rows"), (F.sum("n") * row_bytes).alias("bytes"))


def variance(cfg: EngineConfig, k: int, strategy: str) -> float:
    """Variance of one bin's count over k updates."""
    draws = 2 if cfg.noise_mode == "per_server" else 1
    if strategy == "scan":
        return 2 * (cfg.max_updates / cfg.epsilon) ** 2
    if strategy == "leaf":
        return draws * 2 * k / cfg.epsilon**2
    one = draws * 2 * cfg.scale**2
    levels = [root_level(hi, cfg.branching, cfg.levels) for _, hi in cover_nodes(k, cfg.branching, cfg.levels)]
    return sum(one * (boosted_share(level, cfg.branching) if cfg.boost else 1) for level in levels)


def secure_rows_theory(cfg: EngineConfig, c: int, strategy: str) -> float:
    """Rows that update c takes into secure computation, apart from the deferred buffer."""
    above = root_level(c, cfg.branching, cfg.levels) - 1
    if strategy == "full":
        return cfg.rows_per_update * cfg.branching**above + cfg.m * cfg.d
    if strategy == "tail":
        return cfg.rows_per_update + (above * (cfg.branching - 1) + 1) * cfg.d * cfg.m
    return cfg.rows_per_update + cfg.d * cfg.m


def theory_variance(spark: SparkSession, cfg: EngineConfig, ks: list[int]) -> DataFrame:
    rows = [(k, s, float(variance(cfg.but(height=1) if s == "leaf" else cfg, k, s))) for k in ks for s in ("scan", "leaf", "tree")]
    return spark.createDataFrame(rows, "k long, strategy string, variance double")


def theory_rows(spark: SparkSession, cfg: EngineConfig, ks: list[int]) -> DataFrame:
    rows = [(k, s, float(secure_rows_theory(cfg.but(height=1) if s == "leaf" else cfg, k, s))) for k in ks for s in ("leaf", "full", "tail")]
    return spark.createDataFrame(rows, "c long, strategy string, secure_rows double")


def crossing(errors: DataFrame, a: str, b: str) -> int | None:
    """The first update from which the running mean of a's error exceeds b's; errors: (c, <a>, <b>)."""
    w = Window.orderBy("c").rowsBetween(-15, 15)
    row = errors.withColumn("over", F.avg(a).over(w) > F.avg(b).over(w)).where("over").agg(F.min("c")).first()
    return row[0]


def deferred_theory(k: int, strategy: str) -> float:
    return math.sqrt(k) if strategy == "leaf" else math.sqrt(max(0.0, math.log2(max(1, k))))
