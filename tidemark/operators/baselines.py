"""What the tree is compared with: noise for each query, exact answers, worst-case padding, and other ways to keep a view."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.noise import laplace, rounded
from tidemark.operators.ranks import small


def exact_counts(leaf: DataFrame, queries: DataFrame) -> DataFrame:
    """(c, query_id, exact): true counts of ranges over all blocks up to c, from block histograms."""
    upto = F.sum("cnt").over(Window.partitionBy("bin").orderBy("update_no").rowsBetween(Window.unboundedPreceding, 0))
    total = leaf.withColumn("n", upto)
    by = Window.partitionBy("update_no").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    run = total.withColumn("upto", F.sum("n").over(by))
    hi = run.select(F.col("update_no").alias("c"), F.col("bin").alias("bin_hi"), "upto")
    lo = run.select(F.col("update_no").alias("c"), F.col("bin").alias("bin_lo"), (F.col("upto") - F.col("n")).alias("before"))
    return F.broadcast(queries).join(hi, "bin_hi").join(lo, ["c", "bin_lo"]).select("c", "query_id", (F.col("upto") - F.col("before")).alias("exact"))


def exact_fetch(rows: DataFrame, bins: DataFrame, c: int) -> DataFrame:
    """(query_id, row ...): every row of the blocks up to c in the bins that each query (query_id, bin) asks for. No noise, no dummies: what errors are measured against."""
    return rows.where(F.col("update_no") <= c).join(small(bins), "bin")


def scan_scale(cfg: EngineConfig, kind: str) -> float:
    """Noise scale of one per-query answer: the budget is shared over all updates, and ranges share it over bins too."""
    return cfg.max_updates / cfg.epsilon * (cfg.m if kind == "range" else 1)


def scan_counts(leaf: DataFrame, queries: DataFrame, cfg: EngineConfig, kind: str) -> DataFrame:
    """(c, query_id, answer, exact): each query's own noisy count at each update."""
    exact = exact_counts(leaf, queries)
    noise = rounded(laplace(scan_scale(cfg, kind), cfg.seed, F.lit("scan"), F.lit(kind), F.col("c"), F.col("query_id")))
    return exact.select("c", "query_id", (F.col("exact") + noise).alias("answer"), "exact")


def scan_query(rows: DataFrame, query: tuple[int, int, int], c: int, cfg: EngineConfig, kind: str) -> DataFrame:
    """(answer, exact) of one query by a scan of all rows (update_no, bin) up to c: what the baseline does each time."""
    q, lo, hi = query
    noise = rounded(laplace(scan_scale(cfg, kind), cfg.seed, F.lit("scan"), F.lit(kind), F.lit(c), F.lit(q)))
    n = rows.where(F.col("update_no") <= c).agg(F.coalesce(F.sum(F.col("bin").between(lo, hi).cast("long")), F.lit(0)).alias("exact"))
    return n.select((F.col("exact") + noise).alias("answer"), "exact")


def scan_fetch(rows: DataFrame, query: tuple[int, int, int], c: int, cfg: EngineConfig, order: list[str], kind: str = "point") -> DataFrame:
    """Rows that the per-query baseline returns: matches first, then others, as many as the noisy count says."""
    from tidemark.operators.ranks import sharded_rank

    _, lo, hi = query
    seen = rows.where(F.col("update_no") <= c).withColumn("matches", F.col("bin").between(lo, hi))
    n = scan_query(rows, query, c, cfg, kind).select("answer")
    ranked = sharded_rank(seen, [F.when(F.col("matches"), 0).otherwise(1), *order], (), "_rank")
    return ranked.crossJoin(F.broadcast(n)).where("_rank < answer").drop("_rank", "answer")  # one row


def scan_work(leaf: DataFrame) -> DataFrame:
    """(c, rows, comparators): what one query of the scan costs after each update: all rows so far sorted obliviously by whether they match."""
    from tidemark.operators.metrics import comparators

    n = leaf.groupBy(F.col("update_no").alias("c")).agg(F.sum("cnt").alias("new"))
    n = n.select("c", F.sum("new").over(Window.orderBy("c").rowsBetween(Window.unboundedPreceding, 0)).alias("rows"))  # a row for each update
    return n.select("c", "rows", comparators(F.col("rows")).alias("comparators"))


def scan_fetch_counts(answers: DataFrame, leaf: DataFrame) -> DataFrame:
    """(c, query_id, rows, reals): how many rows the baseline returns, and matching ones among them, from counts alone."""
    n = leaf.groupBy(F.col("update_no").alias("c")).agg(F.sum("cnt").alias("new"))
    n = n.select("c", F.sum("new").over(Window.orderBy("c").rowsBetween(Window.unboundedPreceding, 0)).alias("n"))
    rows = F.greatest(F.lit(0), F.least("answer", "n"))
    return answers.join(F.broadcast(n), "c").select("c", "query_id", rows.alias("rows"), F.least(F.greatest(F.lit(0), F.col("answer")), F.col("exact")).alias("reals"))


def padded_scan(rows: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, rows, reals): without leakage every query touches and returns all rows."""
    n = rows.groupBy("bin").agg(F.count("*").alias("n"))
    met = n.crossJoin(F.broadcast(queries))  # m bins by queries
    return met.groupBy("query_id").agg(F.sum("n").alias("rows"), F.sum(F.when(F.col("bin").between(F.col("bin_lo"), F.col("bin_hi")), F.col("n")).otherwise(0)).alias("reals"))


def remeasure_all(leaf: DataFrame, cfg: EngineConfig) -> DataFrame:
    """(c, bin, est, true_cnt): the whole histogram measured anew at each update, with a share of the budget for each."""
    upto = F.sum("cnt").over(Window.partitionBy("bin").orderBy("update_no").rowsBetween(Window.unboundedPreceding, 0))
    out = leaf.select(F.col("update_no").alias("c"), "bin", upto.alias("true_cnt"))
    noise = rounded(laplace(cfg.max_updates / cfg.epsilon, cfg.seed, F.lit("again"), F.col("c"), F.col("bin")))
    return out.select("c", "bin", (F.col("true_cnt") + noise).alias("est"), "true_cnt")


def predeclared_view(leaf: DataFrame, lo: int, hi: int, cfg: EngineConfig) -> DataFrame:
    """(c, target, new, deferred, view_rows): a view for one query known beforehand, padded or deferred block by block, with the whole budget for each block."""
    one = leaf.groupBy("update_no").agg(F.sum(F.when(F.col("bin").between(lo, hi), F.col("cnt")).otherwise(0)).alias("new"))
    noise = rounded(laplace(1 / cfg.epsilon, cfg.seed, F.lit("view"), F.col("update_no")))
    one = one.withColumn("target", F.greatest(F.lit(0), F.col("new") + noise))
    return deferral(one, [], "new", "target").select(F.col("update_no").alias("c"), "target", "new", "deferred", F.sum("target").over(Window.orderBy("update_no").rowsBetween(Window.unboundedPreceding, 0)).alias("view_rows"))


def deferral(rows: DataFrame, keys: list[str], new: str, target: str) -> DataFrame:
    """Adds `deferred`, the reals that wait after each update if dummies suffice: R = max(0, R' + new - target), as a queue.

    With S the running sum of new - target that is S - min(0, lowest S so far): two windows instead of a loop.
    """
    w = Window.partitionBy(*keys).orderBy("update_no").rowsBetween(Window.unboundedPreceding, 0)
    run = rows.withColumn("_s", F.sum(F.col(new) - F.col(target)).over(w))
    return run.withColumn("deferred", F.col("_s") - F.least(F.lit(0), F.min("_s").over(w))).drop("_s")


def static_index(rows: DataFrame, cfg: EngineConfig) -> DataFrame:
    """(lo, hi, bin, n, start_pos, end_pos): one owner's index over data that never grows: a single update with the whole budget."""
    from tidemark.operators import synopsis as S

    alone = cfg.but(height=1, max_updates=1)
    return S.bin_index(S.synopses(rows.withColumn("update_no", F.lit(1).cast("long")), alone, 1))
