"""Uploads become blocks with an update number; owners pad theirs to a fixed size."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.lineage import stored
from tidemark.functions.noise import laplace, rounded
from tidemark.operators.ranks import sharded_rank, small


#: Slots up to which a noisy volume trigger runs: one driver step each. A slot a minute gives that in two years.
MOST_SLOTS = 1_000_000


@dataclass(frozen=True)
class Timer:
    """A block for each interval of upload time. Public, and narrow: no shuffle."""

    column: str
    seconds: int
    origin: str = "2024-01-01"


@dataclass(frozen=True)
class Counter:
    """A block for each `n` values of a dense integer that numbers uploads from `first` on. Narrow."""

    column: str
    n: int
    first: int = 0


@dataclass(frozen=True)
class Volume:
    """A block for each `n` rows in the given order."""

    n: int
    order: tuple[str, ...]


@dataclass(frozen=True)
class NoisyVolume:
    """A block ends at the first time slot where the rows since the last end, plus noise, reach about `n`."""

    n: int
    epsilon: float
    slot: str
    seed: int = 1


def assign_updates(df: DataFrame, trigger, out: str = "update_no") -> DataFrame:
    if isinstance(trigger, Timer):
        at = F.unix_timestamp(F.col(trigger.column)) - F.unix_timestamp(F.lit(trigger.origin).cast("timestamp"))
        return df.withColumn(out, (F.floor(at / trigger.seconds) + 1).cast("long"))
    if isinstance(trigger, Counter):
        return df.withColumn(out, (F.floor((F.col(trigger.column) - trigger.first) / trigger.n) + 1).cast("long"))
    if isinstance(trigger, Volume):
        return sharded_rank(df, list(trigger.order), out="_at").withColumn(out, (F.floor(F.col("_at") / trigger.n) + 1).cast("long")).drop("_at")
    if isinstance(trigger, NoisyVolume):
        return df.join(small(noisy_ends(df, trigger, out)), trigger.slot)
    raise TypeError(trigger)


def noisy_ends(df: DataFrame, trigger: NoisyVolume, out: str = "update_no") -> DataFrame:
    """(slot, update number): the sparse-vector way. Threshold noise at 2 / eps for each block, slot noise at 4 / eps.

    Slots are public times: their counts, one for each, are the only rows that reach the driver, MOST_SLOTS at most.
    """
    slots = stored(df.groupBy(trigger.slot).count(), "slots")
    if slots.count() > MOST_SLOTS:
        raise ValueError(f"more than {MOST_SLOTS} slots: take coarser ones")
    noise = lambda scale, kind, key: rounded(laplace(scale, trigger.seed, kind, key))
    slots = slots.withColumn("noise", noise(4 / trigger.epsilon, "slot", F.col(trigger.slot))).orderBy(trigger.slot)
    rows = slots.collect()
    spark = df.sparkSession
    limits = [r[0] for r in spark.range(1, len(rows) + 2).select(trigger.n + noise(2 / trigger.epsilon, "threshold", F.col("id"))).collect()]
    update, held, made = 1, 0, []
    for r in rows:
        held += r["count"]
        made.append((r[trigger.slot], update))
        if held + r["noise"] >= limits[update - 1]:
            update, held = update + 1, 0
    return spark.createDataFrame(made, f"{trigger.slot} {dict(df.dtypes)[trigger.slot]}, {out} long")


def pad_uploads(df: DataFrame, owner: str, slot: str, size: int, row_id: str, owners: DataFrame | None = None) -> DataFrame:
    """(owner, slot, row_id, is_real): each owner's upload of each slot filled with dummies to `size` rows.

    owners: (owner, slot) pairs that must upload even if they have nothing. Rows beyond `size` wait, in order of row_id, in the
    owner's next slots: they are not dropped, and the number of slots grows until they fit.
    """
    number = F.dense_rank().over(_window([]).orderBy(slot))
    real = df.select(owner, slot, row_id)
    slots = real.select(slot).distinct().unionByName(owners.select(slot).distinct() if owners is not None else real.select(slot).limit(0)).distinct().withColumn("_n", number.cast("long"))
    # Place of each row in its owner's queue: a queue serves `size` rows a slot. s(j) = max over slots i <= j of (i * size - arrivals before slot i).
    counts = real.groupBy(owner, slot).count()
    grid = (owners.select(owner, slot).distinct() if owners is not None else counts.select(owner, slot)).unionByName(counts.select(owner, slot)).distinct().join(slots, slot)
    grid = grid.join(counts, [owner, slot], "left").fillna(0, ["count"])
    w = _window([owner]).orderBy("_n")
    before = F.coalesce(F.sum("count").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    grid = grid.withColumn("_before", before).withColumn("_shift", F.max(F.col("_n") * size - F.col("_before")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    placed = sharded_rank(real, [row_id], [owner, slot], "_at").join(grid.select(owner, slot, "_before", "_shift"), [owner, slot])
    placed = placed.withColumn("_n", F.floor((F.col("_before") + F.col("_at") + F.col("_shift")) / size)).select(owner, "_n", row_id, F.lit(True).alias("is_real"))
    wanted = grid.select(owner, "_n").unionByName(placed.select(owner, "_n")).distinct()
    have = wanted.join(placed.groupBy(owner, "_n").count(), [owner, "_n"], "left").fillna(0, ["count"])
    fill = have.where(F.col("count") < size).select(owner, "_n", F.explode(F.sequence(F.lit(1), F.lit(size) - F.col("count")))).select(owner, "_n", F.lit(None).cast(dict(df.dtypes)[row_id]).alias(row_id), F.lit(False).alias("is_real"))
    return placed.unionByName(fill).join(slots, "_n", "left").select(owner, slot, F.col("_n").alias("slot_no"), row_id, "is_real")


def _window(keys: list[str]):
    return Window.partitionBy(*keys)


def encode(df: DataFrame, cfg: EngineConfig, value: Column | str, out: str = "bin") -> DataFrame:
    """Rows with their bin; rows without a value have none and are dropped, as missing values are."""
    return df.withColumn(out, cfg.bins.encode(F.col(value) if isinstance(value, str) else value)).where(F.col(out).isNotNull())
