"""Nodes over update numbers: which close at an update, which they absorb, which tile all data so far.

A node of level l covers branching ** (l - 1) updates and closes at its last one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Node = tuple[int, int]


def root_level(i: int, b: int = 2, levels: int = 64) -> int:
    level, size = 1, b
    while level < levels and i % size == 0:
        level, size = level + 1, size * b
    return level


def root_of(i: int, b: int = 2, levels: int = 64) -> Node:
    return i - b ** (root_level(i, b, levels) - 1) + 1, i


def path_nodes(i: int, b: int = 2, levels: int = 64) -> list[Node]:
    """Nodes that close at i, the smallest first."""
    return [(i - b**k + 1, i) for k in range(root_level(i, b, levels))]


def subtree_nodes(i: int, b: int = 2, levels: int = 64) -> list[Node]:
    lo, hi = root_of(i, b, levels)
    out, size = [], 1
    while size <= hi - lo + 1:
        out += [(a, a + size - 1) for a in range(lo, hi + 1, size)]
        size *= b
    return out


def absorbed_roots(i: int, b: int = 2, levels: int = 64) -> list[Node]:
    """Earlier roots that tile root_of(i) together with leaf i, the latest first."""
    out, end, size = [], i - 1, 1
    lo = root_of(i, b, levels)[0]
    while end >= lo:
        for _ in range(b - 1):
            out.append((end - size + 1, end))
            end -= size
        size *= b
    return out


def cover_nodes(c: int, b: int = 2, levels: int = 64) -> list[Node]:
    """The live roots after c updates, which tile 1 .. c."""
    out, at = [], 1
    for level in range(levels, 0, -1):
        size = b ** (level - 1)
        while at + size - 1 <= c:
            out.append((at, at + size - 1))
            at += size
    return out


def nodes_df(spark: SparkSession, updates: int, b: int = 2, levels: int | None = None) -> DataFrame:
    """(lo, hi, level, is_root) of all nodes that close within the updates."""
    most = 1
    while b**most <= updates:
        most += 1
    most = min(most, levels or most)
    grid = spark.range(1, updates + 1).select(F.col("id").alias("hi"), F.explode(F.sequence(F.lit(1), F.lit(most))).alias("level"))
    size = power(b, F.col("level") - 1)
    grid = grid.where(F.col("hi") % size == 0)
    return grid.select((F.col("hi") - size + 1).alias("lo"), "hi", "level", is_root(F.col("hi"), F.col("level"), b, most).alias("is_root"))


def power(b: int, exponent: Column) -> Column:
    return F.pow(F.lit(b), exponent).cast("long")


def is_root(hi: Column, level: Column, b: int, levels: int) -> Column:
    """Whether the node is the largest that closes at hi."""
    return (level == levels) | (hi % power(b, level) != 0)


def live_spans(spark: SparkSession, updates: int, b: int = 2, levels: int | None = None) -> DataFrame:
    """(lo, hi, level, first, last): each root with the updates from which and up to which it is live, by the digits of c: a root (.., hi] is live at c while c cuts no larger node."""
    size = power(b, F.col("level"))
    top = levels or 64
    # Live until the next larger node that has it closes.
    closes = F.when(F.col("level") >= top, F.lit(updates)).otherwise(F.ceil(F.col("hi") / size) * size - 1)
    roots = nodes_df(spark, updates, b, levels).where("is_root")
    return roots.select("lo", "hi", "level", F.col("hi").alias("first"), F.greatest(F.col("hi"), F.least(F.lit(updates), closes.cast("long"))).alias("last"))


def covers(spark: SparkSession, updates: int, b: int = 2, levels: int | None = None) -> DataFrame:
    """(c, lo, hi, level): the live roots after each c. With one level these are all roots so far, for each c: `live_spans` says the same in a row for each root."""
    return live_spans(spark, updates, b, levels).select(F.explode(F.sequence("first", "last")).alias("c"), "lo", "hi", "level")
