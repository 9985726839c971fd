"""Rows into bins of given sizes: what fits, what waits, what is filled up with dummies.

Rows have a bin of their own, is_real, and an arrival order. Counts by (bin, is_real) decide everything, so targets and dummies
stay small frames; only rows that are placed get ranks, in shards. Where `keys` are given (update_no, or a node), each of their values is
a pool of its own with targets of its own, and all are fitted in one plan.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.lineage import stored
from tidemark.operators.ranks import MOST_BROADCAST, cell_join, numbered, sharded_rank, small


def fit_to_bins(rows: DataFrame, targets: DataFrame, order: list[str], spill: bool = True, keys: list[str] | tuple = ()) -> DataFrame:
    """rows (keys..., bin, is_real, ...) with `placed`, `pos` and `index_bin`; targets: (keys..., bin, target).

    Each bin keeps its first `target` rows, reals first. Placed rows stand in bin order; with `spill` the waiting rows, reals
    first, slide into places that are left over at the end, so that the output has as many rows as the targets say (or all there are).
    pos of waiting rows is their place among those that wait. index_bin is the bin that a position means by the targets.
    Bins without a target get no places; an empty pool gives no rows.
    """
    keys = list(keys)
    real_first = F.when(F.col("is_real"), 0).otherwise(1)
    targets = stored(targets.select(*keys, "bin", "target"), "targets")
    ranked = sharded_rank(rows, [real_first, *order], [*keys, "bin"], "_rank").join(small(targets), [*keys, "bin"], "left").fillna(0, ["target"])
    ranked = ranked.withColumn("_in", F.col("_rank") < F.col("target"))
    # From here on a row for each key and bin.
    counts = ranked.groupBy(*keys, "bin").agg(F.count("*").alias("n")).join(targets, [*keys, "bin"], "left").fillna(0, ["target"])
    counts = stored(counts.withColumn("held", F.least("n", "target")), "fit-counts")
    up = Window.partitionBy(*keys).orderBy("bin")
    before = up.rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(*keys, "bin", F.coalesce(F.sum("held").over(before), F.lit(0)).alias("_start"))
    hint = F.broadcast if counts.count() <= MOST_BROADCAST else lambda df: df
    placed = ranked.where("_in").join(hint(starts), [*keys, "bin"]).withColumn("pos", F.col("_start") + F.col("_rank")).drop("_start", "_rank", "_in", "target")
    waiting = sharded_rank(ranked.where("not _in").drop("_in", "target"), [real_first, "bin", "_rank"], keys, "_wait").drop("_rank")
    wanted = targets.groupBy(*keys).agg(F.sum("target").alias("_wanted"))
    totals = counts.groupBy(*keys).agg(F.sum("held").alias("_held"), F.sum("n").alias("_rows"))
    totals = (totals.join(wanted, keys, "left") if keys else totals.crossJoin(wanted)).fillna(0)  # without keys one row each
    free = F.greatest(F.lit(0), F.least("_wanted", "_rows") - F.col("_held")) if spill else F.lit(0)
    totals = totals.select(*keys, "_held", free.alias("_free"))
    waiting = waiting.join(hint(totals), keys) if keys else waiting.crossJoin(F.broadcast(totals))  # without keys one row
    slid = F.col("_wait") < F.col("_free")
    waiting = waiting.withColumn("placed", slid).withColumn("pos", F.when(slid, F.col("_held") + F.col("_wait")).otherwise(F.col("_wait") - F.col("_free"))).drop("_wait", "_held", "_free")
    every = placed.withColumn("placed", F.lit(True)).select(*rows.columns, "placed", "pos").unionByName(waiting.select(*rows.columns, "placed", "pos"))
    if not spill:
        return every.withColumn("index_bin", F.when(F.col("placed"), F.col("bin")))
    ends = F.sum("target").over(up.rowsBetween(Window.unboundedPreceding, 0))
    spans = targets.select(*keys, F.col("bin").alias("index_bin"), (ends - F.col("target")).alias("_low"), ends.alias("_high"))
    found = cell_join(every.where("placed"), "pos", spans, "_low", "_high", keys).drop("_low", "_high")
    rest = every.where("not placed").withColumn("index_bin", F.lit(None).cast(dict(targets.dtypes)["bin"]))
    return found.select(*every.columns, "index_bin").unionByName(rest)


def clamp_to_capacity(targets: DataFrame, n_rows: int | Column, keys: list[str] | tuple = ()) -> DataFrame:
    """(keys..., bin, target) whose running sum stops at n_rows, a number or a column of targets."""
    n = n_rows if isinstance(n_rows, Column) else F.lit(n_rows)
    by = Window.partitionBy(*keys).orderBy("bin")
    upto = F.least(F.sum("target").over(by.rowsBetween(Window.unboundedPreceding, 0)), n)
    clamped = targets.withColumn("_upto", upto)
    return clamped.select(*keys, "bin", (F.col("_upto") - F.coalesce(F.lag("_upto").over(by), F.lit(0))).alias("target"))


def dummy_counts(spark: SparkSession, cfg: EngineConfig, synopsis: DataFrame | None = None, missing: DataFrame | None = None, cells: DataFrame | None = None, keys: list[str] | tuple = ()) -> DataFrame:
    """(keys..., bin, n): dummies to add, by rule. `exact` tells the true counts to whoever sees it: a control for tests.

    synopsis: (keys..., bin, est); missing: (keys..., bin, target, n); cells: (keys..., bin) of all pools, for the bound rule with keys.
    """
    own = [*keys, "bin"]
    if cfg.dummy_rule == "bound":
        cells = cells if cells is not None else spark.range(cfg.m).select(F.col("id").cast("int").alias("bin"))
        return cells.select(*own, F.lit(cfg.d).cast("long").alias("n"))
    if cfg.dummy_rule == "synopsis":
        return synopsis.select(*own, F.greatest(F.lit(0), F.col("est")).cast("long").alias("n"))
    return missing.select(*own, F.greatest(F.lit(0), F.col("target") - F.col("n")).cast("long").alias("n"))


def make_dummies(counts: DataFrame) -> DataFrame:
    """(..., serial, is_real = false) from (..., n): n dummies for each row, numbered from 1."""
    others = [c for c in counts.columns if c != "n"]
    return counts.where("n > 0").select(*others, F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))).alias("serial"), F.lit(False).alias("is_real"))


def truncate_deferred(deferred: DataFrame, cfg: EngineConfig, absorbed: int | Column, n_rows: int | Column, n_real: int | Column) -> DataFrame:
    """deferred (pos, is_real, ...) without its last m * d * absorbed rows; under `guard` never a real one. Numbers may be columns, for several buffers at once."""
    of = lambda x: x if isinstance(x, Column) else F.lit(x)
    keep = F.greatest(F.lit(0), of(n_rows) - of(absorbed) * (cfg.m * cfg.d))
    if cfg.cut_rule == "guard":
        keep = F.greatest(keep, of(n_real))
    return deferred.where(F.col("pos") < keep)


def split_tails(stores: DataFrame, index: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """(heads, tails) of stores (lo, hi, pos, ...) by index (lo, hi, bin, n, start_pos, end_pos): the last d rows of each bin are the tail. Public positions only."""
    met = cell_join(stores, "pos", index.select("lo", "hi", F.col("bin").alias("index_bin"), "n", "start_pos", "end_pos"), "start_pos", "end_pos", ["lo", "hi"])
    head = F.col("pos") - F.col("start_pos") < F.greatest(F.lit(0), F.col("n") - d)
    drop = ("n", "start_pos", "end_pos")
    return met.where(head).drop(*drop), met.where(~head).drop(*drop)


def stitch_bins(heads: DataFrame, patched: DataFrame, keys: list[str] | tuple = ()) -> DataFrame:
    """One store (for each value of keys) from heads (keys..., lo, hi, pos, index_bin, ...) and fitted rows (keys..., pos, index_bin, ...): in each bin the heads, oldest store first, then the fitted rows."""
    shared = [c for c in heads.columns if c in patched.columns and c not in ("pos", "index_bin")]
    a = heads.select(*shared, "index_bin", F.lit(0).alias("_kind"), F.col("hi").cast("long").alias("_of"), F.col("pos").alias("_at"))
    b = patched.select(*shared, "index_bin", F.lit(1).alias("_kind"), F.lit(0).cast("long").alias("_of"), F.col("pos").alias("_at"))
    return sharded_rank(a.unionByName(b), ["index_bin", "_kind", "_of", "_at"], keys, "pos").drop("_kind", "_of", "_at")


def _network(last: np.ndarray, value: np.ndarray, merge: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """A bitonic network over a power of two of (last, value): which places are compared depends on their number alone. merge: the input rises, then falls."""
    n, at = len(value), np.arange(len(value))
    k = n if merge else 2
    while k <= n:
        j = k // 2
        while j:
            i = at[at & j == 0]
            above = (last[i] > last[i + j]) | ((last[i] == last[i + j]) & (last[i] == 0) & (value[i] > value[i + j]))
            below = (last[i] < last[i + j]) | ((last[i] == last[i + j]) & (last[i] == 0) & (value[i] < value[i + j]))
            swap = i[np.where(i & k == 0, above, below).astype(bool)]
            last[swap], last[swap + j] = last[swap + j], last[swap]
            value[swap], value[swap + j] = value[swap + j], value[swap]
            j //= 2
        k *= 2
    return last, value


def oblivious_sort(df: DataFrame, key: str, network: str = "bitonic", block: int = 1 << 14) -> DataFrame:
    """df in ascending order of `key` as (place, key), nulls last, by a bitonic network whose comparisons do not depend on the data.

    Rows stand in blocks of `block` places. Each block is sorted by the network in one task; then whole blocks are the network's items, and to compare two of
    them is to merge them and give one the lower, the other the upper half: a task holds two blocks. With b blocks that takes
    log2(b) * (log2(b) + 1) / 2 rounds, each a shuffle of all rows, written to the shared folder. Empty places hold padding, which is not stored.
    """
    if network != "bitonic" or block & (block - 1):
        raise ValueError("a bitonic network over blocks of a power of two")
    kind = dict(df.dtypes)[key]
    shape = f"block long, pos long, k {kind}"
    rows = numbered(df.select(F.col(key).alias("k")), "place")
    now = rows.select(F.floor(F.col("place") / block).alias("block"), (F.col("place") % block).alias("pos"), "k")

    def padded(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
        own = pdf.sort_values("pos")["k"]
        none = own.isna().to_numpy()
        values = own.to_numpy()
        fill = values[~none][0] if (~none).any() else None
        value = np.zeros(block) if fill is None else np.full(block, fill, values.dtype)
        if fill is not None:
            value[: len(own)] = np.where(none, fill, values) if none.any() else values
        last = np.full(block, 2, np.int8)
        last[: len(own)] = none
        return last, value

    def out(number: int, last: np.ndarray, value: np.ndarray) -> pd.DataFrame:
        n = int((last < 2).sum())
        k = pd.Series(value[:n]).astype(object).where(last[:n] == 0, None) if (last[:n] == 1).any() else pd.Series(value[:n])
        return pd.DataFrame({"block": np.full(n, number, np.int64), "pos": np.arange(n, dtype=np.int64), "k": k})

    def alone(pdf: pd.DataFrame) -> pd.DataFrame:
        return out(int(pdf["block"].iloc[0]), *_network(*padded(pdf)))

    def round_of(j: int, k: int):
        def two(pdf: pd.DataFrame) -> pd.DataFrame:
            low = int(pdf["block"].iloc[0]) & ~j
            a, b = padded(pdf[pdf["block"] == low]), padded(pdf[pdf["block"] != low])
            # A block of padding or nulls alone takes any value of the other's type: values of such places are never compared.
            some = next((x[1] for x in (a, b) if (x[0] == 0).any()), np.zeros(block))
            a, b = (x if (x[0] == 0).any() else (x[0], np.full(block, some[0], some.dtype)) for x in (a, b))
            last, value = _network(np.concatenate([a[0], b[0][::-1]]), np.concatenate([a[1], b[1][::-1]]), merge=True)
            halves = (low, low | j) if low & k == 0 else (low | j, low)
            return pd.concat([out(halves[0], last[:block], value[:block]), out(halves[1], last[block:], value[block:])])

        return two

    now = stored(now.groupBy("block").applyInPandas(alone, shape), "network")
    blocks = -(-now.count() // block)
    size = 1 << max(0, (blocks - 1).bit_length())
    k = 2
    while k <= size:
        j = k // 2
        while j:
            now = stored(now.groupBy(F.col("block").bitwiseAND(F.lit(~j))).applyInPandas(round_of(j, k), shape), "network")
            j //= 2
        k *= 2
    return now.select((F.col("block") * block + F.col("pos")).alias("place"), F.col("k").alias(key))
