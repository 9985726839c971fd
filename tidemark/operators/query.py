"""Predicate queries: which bins, what the synopses say, which rows the index names."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions.intervals import covers
from tidemark.functions.sharing import join_shares, split_shares
from tidemark.operators.ranks import cell_join


def bins_for(spark: SparkSession, predicates: dict[int, str], spec: BinSpec, name: str = "value") -> DataFrame:
    """(query_id, bin): bins whose representative satisfies each SQL predicate over `name`. m rows are tested for each query."""
    bins = spark.range(spec.m).select(F.col("id").cast("int").alias("bin")).withColumn(name, spec.representative(F.col("bin")))
    none = spark.createDataFrame([], "query_id long, bin int")
    for q, text in predicates.items():
        none = none.unionByName(bins.where(text).select(F.lit(q).cast("long").alias("query_id"), "bin"))
    return none


def point_queries(spark: SparkSession, m: int) -> DataFrame:
    """(query_id, bin_lo, bin_hi): one query for each bin."""
    return spark.range(m).select(F.col("id").alias("query_id"), F.col("id").cast("int").alias("bin_lo"), F.col("id").cast("int").alias("bin_hi"))


def range_list(m: int, most: int | None = 800) -> list[tuple[int, int]]:
    every = [(a, b) for a in range(m) for b in range(a, m)]
    by = sorted(every, key=lambda r: hashlib.md5(f"{r[0]}|{r[1]}".encode()).hexdigest())
    return by if most is None else by[:most]


def range_queries(spark: SparkSession, m: int, most: int | None = 800) -> DataFrame:
    """(query_id, bin_lo, bin_hi): the ranges of lowest MD5 out of m (m + 1) / 2; all of them with most=None."""
    a = spark.range(m).select(F.explode(F.sequence(F.col("id"), F.lit(m - 1))).alias("bin_hi"), F.col("id").alias("bin_lo"))
    by = Window.orderBy(F.md5(F.concat_ws("|", "bin_lo", "bin_hi")))
    rows = a.select((F.row_number().over(by) - 1).cast("long").alias("query_id"), F.col("bin_lo").cast("int"), F.col("bin_hi").cast("int"))
    return rows if most is None else rows.where(F.col("query_id") < most)


def prepared(spark: SparkSession, synopsis: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """(c, bin, est, true_cnt, upto, true_upto): the sum of the live synopses after each update, and its running sum over bins."""
    live = covers(spark, updates, cfg.branching, cfg.levels)
    sums = synopsis.join(live.select("c", "lo", "hi"), ["lo", "hi"]).groupBy("c", "bin").agg(F.sum("est").alias("est"), F.sum("true_cnt").alias("true_cnt"))
    by = Window.partitionBy("c").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    return sums.withColumn("upto", F.sum("est").over(by)).withColumn("true_upto", F.sum("true_cnt").over(by))


def count_query(view: DataFrame, queries: DataFrame) -> DataFrame:
    """(c, query_id, answer, exact) of ranges (query_id, bin_lo, bin_hi): a difference of two running sums, not a sum over bins."""
    hi = view.select("c", F.col("bin").alias("bin_hi"), "upto", "true_upto")
    lo = view.select("c", F.col("bin").alias("bin_lo"), (F.col("upto") - F.col("est")).alias("before"), (F.col("true_upto") - F.col("true_cnt")).alias("true_before"))
    met = F.broadcast(queries).join(hi, "bin_hi").join(lo, ["c", "bin_lo"])
    return met.select("c", "query_id", (F.col("upto") - F.col("before")).alias("answer"), (F.col("true_upto") - F.col("true_before")).alias("exact"))


def count_bins(view: DataFrame, bins: DataFrame) -> DataFrame:
    """(c, query_id, answer, exact) of any bin sets (query_id, bin)."""
    return view.join(F.broadcast(bins), "bin").groupBy("c", "query_id").agg(F.sum("est").alias("answer"), F.sum("true_cnt").alias("exact"))


def fetch_counts(segments: DataFrame, live: DataFrame, queries: DataFrame) -> DataFrame:
    """(c, query_id, rows, reals, own): rows that range queries fetch after each update, reals among them, and reals whose own bin is asked for.

    segments: runs of stores; live: (c, lo, hi), or a span of updates (lo, hi, first, last) for each root. All from runs: no row is read. Each store counts once for a
    query, where it becomes live, and is taken off where it ceases to be; running sums over the updates do the rest.
    """
    if "c" in live.columns:
        spans, updates = live.groupBy("lo", "hi").agg(F.min("c").alias("first"), F.max("c").alias("last")), live.select("c").distinct()
    else:
        spans, updates = live, live.select(F.col("hi").alias("c")).distinct()  # a root closes at each update
    by = segments.groupBy("lo", "hi", "index_bin", "own_bin", "is_real").agg(F.sum("n").alias("n"))
    met = by.join(F.broadcast(queries), F.col("index_bin").between(F.col("bin_lo"), F.col("bin_hi")))
    own = F.col("is_real") & F.col("own_bin").between(F.col("bin_lo"), F.col("bin_hi"))
    one = met.groupBy("lo", "hi", "query_id").agg(F.sum("n").alias("rows"), F.sum(F.when(F.col("is_real"), F.col("n")).otherwise(0)).alias("reals"), F.sum(F.when(own, F.col("n")).otherwise(0)).alias("own"))
    kinds = ("rows", "reals", "own")
    one = one.join(spans.select(F.col("lo").cast("int"), F.col("hi").cast("int"), "first", "last"), ["lo", "hi"])
    steps = one.select("query_id", *kinds, F.explode(F.array(F.struct(F.col("first").alias("c"), F.lit(1).alias("sign")), F.struct((F.col("last") + 1).alias("c"), F.lit(-1).alias("sign")))).alias("at"))
    steps = steps.select("at.c", "query_id", *[(F.col(k) * F.col("at.sign")).alias(k) for k in kinds])
    every = updates.crossJoin(F.broadcast(queries.select("query_id")))  # updates by queries: both public and small
    steps = steps.unionByName(every.select("c", "query_id", *[F.lit(0).cast("long").alias(k) for k in kinds])).groupBy("c", "query_id").agg(*[F.sum(k).alias(k) for k in kinds])
    upto = Window.partitionBy("query_id").orderBy("c").rowsBetween(Window.unboundedPreceding, 0)
    return steps.select("c", "query_id", *[F.sum(k).over(upto).alias(k) for k in kinds]).join(updates, "c", "left_semi")


class SharedStore:
    """A store as two servers hold it: positions are public, everything else of a row, whether it is real included, is shared.

    rows: (lo, hi, pos, is_real, bin, ...) of live stores, dummies among them; payload: integer columns. index: (lo, hi, bin, start_pos, end_pos)
    of the same stores, public. Fetching moves what the index names from both servers and nothing else.
    """

    KEY = ["lo", "hi", "pos"]

    def __init__(self, rows: DataFrame, index: DataFrame, payload: list[str], seed=1):
        self.payload, self.index = ["is_real", "bin", *payload], index
        plain = rows.select(*self.KEY, F.col("is_real").cast("long").alias("is_real"), *[F.coalesce(F.col(c).cast("long"), F.lit(0)).alias(c) for c in self.payload[1:]])
        self.servers = split_shares(plain, self.KEY, self.payload, "xor64", seed)

    def fetch(self, bins: DataFrame) -> tuple[DataFrame, DataFrame]:
        """What each server sends for (query_id, bin): its shares of the rows at the positions that the index names, with the query."""
        spans = self.index.select("lo", "hi", "bin", "start_pos", "end_pos").join(bins, "bin").select("lo", "hi", "query_id", "start_pos", "end_pos")
        one = lambda server: cell_join(server, "pos", spans, "start_pos", "end_pos", ["lo", "hi"]).drop("start_pos", "end_pos")
        return one(self.servers[0]), one(self.servers[1])

    def open(self, sent: tuple[DataFrame, DataFrame], strip: bool = True) -> DataFrame:
        """(query_id, lo, hi, pos, is_real, bin, payload...) of what both servers sent; with `strip` without dummies."""
        got = join_shares(*sent, ["query_id", *self.KEY], self.payload, "xor64").withColumn("is_real", F.col("is_real") == 1)
        return got.where("is_real") if strip else got


class Analyst:
    """A role's view on stores. Untrusted analysts get counts only."""

    def __init__(self, role: str, stores: DataFrame, view: DataFrame):
        if role not in ("trusted", "untrusted"):
            raise ValueError(role)
        self.role, self.stores, self.view = role, stores, view

    def count(self, bins: DataFrame) -> DataFrame:
        return count_bins(self.view, bins)

    def fetch(self, bins: DataFrame, strip: bool = False) -> DataFrame:
        """(query_id, row ...) of the stores' rows in the bins that the index names, dummies among them unless stripped."""
        if self.role != "trusted":
            raise PermissionError("untrusted analysts get aggregates only")
        rows = self.stores.join(F.broadcast(bins.select("query_id", F.col("bin").alias("index_bin"))), "index_bin")
        return rows.where("is_real") if strip else rows


def aggregates(view: DataFrame, spec: BinSpec) -> DataFrame:
    """(c, total, mean, median): further aggregates from released counts; each bin's rows count as its representative."""
    v = spec.representative(F.col("bin"))
    n = F.greatest(F.lit(0), F.col("est"))
    by = Window.partitionBy("c").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    run = view.withColumn("n", n).withColumn("v", v).withColumn("run", F.sum(n).over(by)).withColumn("all", F.sum(n).over(Window.partitionBy("c")))
    return run.groupBy("c").agg(F.sum(F.col("n") * F.col("v")).alias("total"), (F.sum(F.col("n") * F.col("v")) / F.sum("n")).alias("mean"), F.min(F.when(2 * F.col("run") >= F.col("all"), F.col("v"))).alias("median"))
