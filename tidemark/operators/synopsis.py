"""Noisy histograms over the tree of updates, estimates for its roots, and their running sums as an index.

All updates come from one plan: counts by block and bin, lifted to nodes by an explode over levels (never a range join), noise
keyed by node and bin, and a closed form of bottom-up averaging: node u of height j inside a root of height l weighs
(k ** j - k ** (j - 1)) / (k ** l - 1) for branching k, so an estimate is one weighted sum over the subtree.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.intervals import is_root, power
from tidemark.functions.lineage import stored
from tidemark.functions.noise import draw

NODE = ["lo", "hi", "level"]


def leaf_histograms(rows: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """(update_no, bin, cnt) of real rows (update_no, bin[, is_real]); every bin of every block has a row."""
    return dense(counted(rows), cfg, updates)


def counted(rows: DataFrame) -> DataFrame:
    """(update_no, bin, cnt) of real rows, for the cells that have any: the one pass over the rows that synopses need."""
    if "is_real" in rows.columns:
        rows = rows.where("is_real")
    return rows.groupBy("update_no", "bin").agg(F.count("*").alias("cnt"))


def dense(counts: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """Counts with a row for every bin of every block. They are shuffled: their file may be small, what a driver would hold to broadcast them is not."""
    grid = counts.sparkSession.range(1, updates + 1).select(F.col("id").alias("update_no"), F.explode(F.sequence(F.lit(0), F.lit(cfg.m - 1))).alias("bin"))
    return grid.join(counts.hint("merge"), ["update_no", "bin"], "left").select("update_no", "bin", F.coalesce("cnt", F.lit(0)).alias("cnt"))


def leaf_once(rows: DataFrame, cfg: EngineConfig) -> tuple[DataFrame, int]:
    """(leaf histograms, number of updates) of all rows: one pass over the rows, whose counts are written, and everything else reads those."""
    counts = stored(counted(rows), "leaf")
    updates = counts.agg(F.coalesce(F.max("update_no"), F.lit(0))).first()[0]
    return dense(counts, cfg, updates), updates


def _levels(cfg: EngineConfig, updates: int) -> int:
    most = 1
    while cfg.branching**most <= updates:
        most += 1
    return min(most, cfg.levels)


def _epoch(df: DataFrame) -> list[str]:
    return [c for c in ("epoch",) if c in df.columns]


def _own(df: DataFrame, cfg: EngineConfig, updates: int) -> int:
    """The most updates that a tree of df has."""
    return min(updates, cfg.max_updates) if _epoch(df) else updates


def _closed(df: DataFrame, cfg: EngineConfig, updates: int, hi: str) -> Column:
    """Whether a node that ends at `hi` of its tree closes within the updates."""
    size = cfg.max_updates
    return (F.col(hi) <= size) & (F.col("epoch") * size + F.col(hi) <= updates) if _epoch(df) else F.col(hi) <= updates


def _seed(df: DataFrame, cfg: EngineConfig) -> Column | None:
    """The noise key of each row's epoch, as `cfg.in_epoch` has it."""
    if _epoch(df):
        return F.when(F.col("epoch") == 0, F.lit(str(cfg.seed))).otherwise(F.concat(F.lit(f"{cfg.seed}/"), F.col("epoch").cast("string")))
    return None


def node_histograms(leaf: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """(lo, hi, level, bin, true_cnt) of every node that closes within the updates. Here and below, with a column `epoch`: of each epoch's own tree."""
    b = cfg.branching
    rows = leaf.withColumn("level", F.explode(F.sequence(F.lit(1), F.lit(_levels(cfg, _own(leaf, cfg, updates))))))
    size = power(b, F.col("level") - 1)
    rows = rows.withColumn("hi", F.ceil(F.col("update_no") / size) * size).where(_closed(leaf, cfg, updates, "hi"))
    return rows.groupBy(*_epoch(leaf), (F.col("hi") - size + 1).cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"), "level", "bin").agg(F.sum("cnt").alias("true_cnt"))


def noisy_histograms(nodes: DataFrame, cfg: EngineConfig) -> DataFrame:
    """nodes with `noise` and `noisy`: one release of each node's histogram by the configured mechanism."""
    if cfg.mechanism == "laplace":
        out = nodes.withColumn("noise", draw(cfg, "syn", F.col("lo"), F.col("hi"), F.col("bin"), seed=_seed(nodes, cfg)))
        return out.withColumn("noisy", F.col("true_cnt") + F.col("noise"))
    node = [*_epoch(nodes), *NODE]
    by = Window.partitionBy(*node).orderBy("bin")
    if cfg.mechanism == "prefix":
        # Running sums: one row moves up to m of them, so each draw has m times the scale.
        upto = F.sum("true_cnt").over(by.rowsBetween(Window.unboundedPreceding, 0)) + draw(cfg, "prefix", F.col("lo"), F.col("hi"), F.col("bin"), scale=cfg.scale * cfg.m, seed=_seed(nodes, cfg))
        out = nodes.withColumn("_upto", upto).withColumn("noisy", F.col("_upto") - F.coalesce(F.lag("_upto").over(by), F.lit(0)))
        return out.withColumn("noise", F.col("noisy") - F.col("true_cnt")).select(*node, "bin", "true_cnt", "noise", "noisy")
    return _bin_tree(nodes, cfg)


def _bin_tree(nodes: DataFrame, cfg: EngineConfig) -> DataFrame:
    """A binary tree over bins: its levels share the budget; each bin's estimate agrees with all of them by least squares.

    Bottom-up averages, then a walk down that gives each parent's surplus to its two children in equal parts.
    """
    node = [*_epoch(nodes), *NODE]
    depth = max(1, math.ceil(math.log2(cfg.m))) + 1
    rows = nodes.withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(depth)))).withColumn("part", F.floor(F.col("bin") / power(2, F.col("k") - 1)))
    rows = rows.groupBy(*node, "k", "part").agg(F.sum("true_cnt").alias("t"))
    rows = rows.withColumn("y", F.col("t") + draw(cfg, "bins", F.col("lo"), F.col("hi"), F.col("k"), F.col("part"), scale=cfg.scale * depth, seed=_seed(nodes, cfg)))
    # Height j inside height l: the same weights as for the tree of updates.
    up = rows.withColumn("l", F.explode(F.sequence(F.col("k"), F.lit(depth)))).withColumn("top", F.floor(F.col("part") / power(2, F.col("l") - F.col("k"))))
    est = up.groupBy(*node, F.col("l").alias("k"), F.col("top").alias("part")).agg((F.sum(power(2, F.col("k") - 1) * F.col("y")) / (power(2, F.first("l")) - 1)).alias("z"))
    final = est.where(F.col("k") == depth).withColumn("h", F.col("z"))
    for k in range(depth - 1, 0, -1):
        child = est.where(F.col("k") == k)
        sums = child.groupBy(*node, F.floor(F.col("part") / 2).alias("part")).agg(F.sum("z").alias("both"), F.count("*").alias("n"))
        over = final.join(sums, [*node, "part"]).select(*node, F.col("part").alias("up"), ((F.col("h") - F.col("both")) / F.col("n")).alias("more"))
        final = child.withColumn("up", F.floor(F.col("part") / 2)).join(over, [*node, "up"]).withColumn("h", F.col("z") + F.col("more")).select(*node, "k", "part", "z", "h")
    leaf = final.select(*node, F.col("part").cast("int").alias("bin"), F.floor(F.col("h") + 0.5).cast("long").alias("noisy"))
    return nodes.join(leaf, [*node, "bin"]).withColumn("noise", F.col("noisy") - F.col("true_cnt")).select(*node, "bin", "true_cnt", "noise", "noisy")


def boosted(noisy: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """(lo, hi, level, bin, true_cnt, num, den, est) of every root: est = num / den rounded, an average over its subtree."""
    node, b, top = [*_epoch(noisy), *NODE], cfg.branching, _levels(cfg, _own(noisy, cfg, updates))
    roots = noisy.where(is_root(F.col("hi"), F.col("level"), b, top))
    if not cfg.boost:
        return roots.select(*node, "bin", "true_cnt", F.col("noisy").alias("num"), F.lit(1).cast("long").alias("den"), F.col("noisy").alias("est"))
    up = noisy.withColumn("root_level", F.explode(F.sequence(F.col("level"), F.lit(top))))
    size = power(b, F.col("root_level") - 1)
    up = up.withColumn("root_hi", (F.ceil(F.col("hi") / size) * size).cast("long")).where(_closed(noisy, cfg, updates, "root_hi") & is_root(F.col("root_hi"), F.col("root_level"), b, top))
    weight = power(b, F.col("level") - 1) * (b - 1)
    sums = up.groupBy(*_epoch(noisy), (F.col("root_hi") - size + 1).alias("lo"), F.col("root_hi").alias("hi"), F.col("root_level").alias("level"), "bin").agg(
        F.sum(weight * F.col("noisy")).alias("num"), F.sum(F.when(F.col("level") == F.col("root_level"), F.col("true_cnt"))).alias("true_cnt")
    )
    den = power(b, F.col("level")) - 1
    return sums.select(*node, "bin", "true_cnt", "num", den.alias("den"), _rounded_ratio(F.col("num"), den).alias("est"))


def _rounded_ratio(num: Column, den: Column) -> Column:
    """floor(num / den + 1 / 2) in whole numbers."""
    up = 2 * num + den
    return ((up - F.pmod(up, 2 * den)) / (2 * den)).cast("long")


def synopses(rows: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """Every root's estimates, from rows (update_no, bin): counts, noise and boost in one plan."""
    return from_leaf(leaf_histograms(rows, cfg, updates), cfg, updates)


def from_leaf(leaf: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """Every root's estimates, from leaf histograms."""
    return boosted(noisy_histograms(node_histograms(leaf, cfg, updates), cfg), cfg, updates)


def epoch_synopses(leaf: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """`from_leaf` of a run longer than cfg.max_updates: a fresh tree with noise of its own for each epoch, over disjoint rows. lo and hi count over all epochs.

    One plan, in which the epoch is a key, however many epochs there are.
    """
    size, c = cfg.max_updates, F.col("update_no") - 1
    own = leaf.withColumn("epoch", F.floor(c / size).cast("long")).withColumn("update_no", F.pmod(c, F.lit(size)) + 1)
    made, before = from_leaf(own, cfg, updates), F.col("epoch") * size
    return made.withColumn("lo", F.col("lo") + before).withColumn("hi", F.col("hi") + before).drop("epoch")


def consistent_tree(noisy: DataFrame, cfg: EngineConfig, updates: int) -> DataFrame:
    """(lo, hi, level, bin, value): estimates of every node below each root that add up to their parents'. A node meets all that closed above it in one join, however many levels there are.

    That join is shuffled: Spark would go by the size of the averages' file, which is a fraction of what a driver has to hold to broadcast them.
    """
    b, top = cfg.branching, _levels(cfg, updates)
    # z: average over each node's own subtree.
    up = noisy.withColumn("l", F.explode(F.sequence(F.col("level"), F.lit(top))))
    size = power(b, F.col("l") - 1)
    up = up.withColumn("h", (F.ceil(F.col("hi") / size) * size).cast("long")).where(F.col("h") <= updates)
    z = up.groupBy((F.col("h") - size + 1).alias("lo"), F.col("h").alias("hi"), F.col("l").alias("level"), "bin").agg(
        (F.sum(power(b, F.col("level") - 1) * (b - 1) * F.col("noisy")) / (power(b, F.first("l")) - 1)).alias("z")
    )
    z = stored(z, "averages")
    width = power(b, F.col("level"))
    # own: a node's z, all: its children's sum.
    own = z.select(F.col("hi").alias("h"), F.col("level").alias("l"), "bin", F.col("z").alias("own"), F.lit(None).cast("double").alias("part"))
    parts = z.select((F.ceil(F.col("hi") / width) * width).cast("long").alias("h"), (F.col("level") + 1).alias("l"), "bin", F.lit(None).cast("double").alias("own"), F.col("z").alias("part"))
    above = own.unionByName(parts).groupBy("h", "l", "bin").agg(F.max("own").alias("own"), F.sum("part").alias("all")).where("own is not null and all is not null")
    below = z.where(F.col("level") < top).withColumn("l", F.explode(F.sequence(F.col("level") + 1, F.lit(top))))
    below = below.withColumn("h", (F.ceil(F.col("hi") / size) * size).cast("long")).select("h", "l", *NODE, "bin", "z")
    met = z.select(*NODE, "bin", "z", F.lit(None).cast(_ABOVE).alias("up")).unionByName(below.join(above.hint("merge"), ["h", "l", "bin"]).select(*NODE, "bin", "z", F.struct((-F.col("l")).alias("depth"), "own", "all").cast(_ABOVE).alias("up")))
    met = met.groupBy(*NODE, "bin").agg(F.first("z").alias("z"), F.sort_array(F.collect_list("up")).alias("ups"))
    # From the root down, each hands its surplus over its children to them in equal parts.
    more = F.aggregate("ups", F.lit(0.0), lambda more, a: (a["own"] + more - a["all"]) / b)
    return met.select(*NODE, "bin", (F.col("z") + more).alias("value"))


_ABOVE = "struct<depth: int, own: double, all: double>"


def bin_index(synopsis: DataFrame, count: str = "est") -> DataFrame:
    """(lo, hi, bin, n, start_pos, end_pos): each bin's positions, [start, end), from counts not below zero."""
    n = F.greatest(F.lit(0), F.col(count))
    upto = F.sum(n).over(Window.partitionBy("lo", "hi").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))
    return synopsis.select("lo", "hi", "bin", n.alias("n"), (upto - n).alias("start_pos"), upto.alias("end_pos"))


def hist_add(a: DataFrame, b: DataFrame, keys: list[str], count: str = "n") -> DataFrame:
    return a.select(*keys, count).unionByName(b.select(*keys, count)).groupBy(*keys).agg(F.sum(count).alias(count))


def hist_sub(a: DataFrame, b: DataFrame, keys: list[str], count: str = "n") -> DataFrame:
    return a.select(*keys, F.col(count).alias("x")).join(b.select(*keys, F.col(count).alias("y")), keys, "full_outer").select(*keys, (F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))).alias(count))
