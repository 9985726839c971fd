"""All store updates from counts: placement depends only on how many real rows each block has in each bin.

A store, a deferred buffer, heads and tails are lists of runs. A run of real rows is (bin, "r", first rank, n), ranks being the
arrival order inside a bin over all blocks; a run of dummies is (bin, "d", first serial, n). Fitting, truncating, splitting and stitching
cut and join runs, so T updates over m bins cost about T * m steps however many rows there are. What comes out
tells for every store which ranks stand where: one join then lays out 100 TB, instead of T jobs in a row.

Inputs are per-block counts, T * m numbers; true counts stay on the side that may see them, only synopsis-sized results leave it.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.intervals import absorbed_roots, root_of
from tidemark.operators.ranks import cell_join

Run = tuple[int, str, int, int]  # own bin, kind, first, n


def _take(runs: list[Run], n: int) -> tuple[list[Run], list[Run]]:
    """The first n rows of runs, and the rest."""
    head, i = [], 0
    for i, (bin_, kind, first, size) in enumerate(runs):
        if n < size:
            if n > 0:
                head.append((bin_, kind, first, n))
            return head, [(bin_, kind, first + max(n, 0), size - max(n, 0)), *runs[i + 1 :]]
        head.append(runs[i])
        n -= size
    return head, []


def _joined(runs: list[Run]) -> list[Run]:
    """The same rows in the same order, runs that go on in the next one being one run: what waits for long stays as short as its gaps are few."""
    out: list[Run] = []
    for bin_, kind, first, n in runs:
        if out and out[-1][:2] == (bin_, kind) and out[-1][2] + out[-1][3] == first:
            n, first = n + out[-1][3], out.pop()[2]
        out.append((bin_, kind, first, n))
    return out


def _size(runs: list[Run], kind: str | None = None) -> int:
    return sum(r[3] for r in runs if kind is None or r[1] == kind)


@dataclass
class State:
    """Live stores by node (a list of runs for each bin that the index names), the deferred buffer, and how many rows came so far."""

    stores: dict = field(default_factory=dict)
    deferred: list = field(default_factory=list)
    arrived: list = field(default_factory=list)
    serials: list = field(default_factory=list)


def fit(pool: list[Run], targets: list[int], spill: bool) -> tuple[list[list[Run]], list[Run]]:
    """(runs in each bin of the output as the index names it, what waits): reals before dummies, by rank, in each bin."""
    by: dict[int, list[Run]] = {}
    for r in pool:
        by.setdefault(r[0], []).append(r)
    placed, waiting = [], []
    for b in range(len(targets)):
        own = sorted(by.get(b, []), key=lambda r: (r[1] != "r", r[2]))
        head, rest = _take(own, targets[b])
        placed.append(head)
        waiting += rest
    waiting.sort(key=lambda r: (r[1] != "r", r[0], r[2]))
    if not spill:
        return placed, waiting
    flat = [r for head in placed for r in head]
    slid, waiting = _take(waiting, sum(targets) - _size(flat))
    flat, out = flat + slid, []
    for t in targets:
        head, flat = _take(flat, t)
        out.append(head)
    return out, waiting


def step(state: State, cfg: EngineConfig, c: int, new: list[int], estimates: list[int]) -> dict:
    """Update c: changes state, returns the new root's store and the update's costs. new: real rows of the block in each bin."""
    m, b = cfg.m, cfg.branching
    if not state.arrived:
        state.arrived, state.serials = [0] * m, [0] * m
    node, absorbed = root_of(c, b, cfg.levels), absorbed_roots(c, b, cfg.levels)
    before = [state.stores.pop(n) for n in sorted(absorbed)]
    goal = [max(0, e) for e in estimates]
    heads: list[list[Run]] = [[] for _ in range(m)]
    tails: list[Run] = []
    for store in before:
        for k, runs in enumerate(store):
            head, tail = _take(runs, max(0, _size(runs) - cfg.d)) if cfg.strategy == "tail" else ([], runs)
            heads[k] += head
            tails += tail
    wanted = [max(0, g - _size(h)) for g, h in zip(goal, heads)]
    negative = sum(max(0, _size(h) - g) for g, h in zip(goal, heads))
    fresh = [(k, "r", state.arrived[k], n) for k, n in enumerate(new) if n]
    state.arrived = [a + n for a, n in zip(state.arrived, new)]
    pool = tails + state.deferred + fresh
    have = [0] * m
    for r in pool:
        have[r[0]] += r[3]
    add = {"bound": [cfg.d] * m, "synopsis": goal, "exact": [max(0, w - h) for w, h in zip(wanted, have)]}[cfg.dummy_rule]
    pool += [(k, "d", state.serials[k], n) for k, n in enumerate(add) if n]
    state.serials = [s + n for s, n in zip(state.serials, add)]
    total, targets, left = _size(pool), [], 0
    left = total
    for w in wanted:
        targets.append(min(w, left))
        left -= targets[-1]
    fitted, waiting = fit(pool, targets, cfg.spill)
    short = sum(targets) - sum(map(_size, fitted))
    keep = max(0, _size(waiting) - m * cfg.d * len(absorbed))
    if cfg.cut_rule == "guard":
        keep = max(keep, _size(waiting, "r"))
    kept, cut = _take(waiting, keep)
    state.deferred = _joined(kept)
    state.stores[node] = [h + f for h, f in zip(heads, fitted)]
    return {
        "update_no": c, "lo": node[0], "hi": node[1], "store": state.stores[node], "secure_rows": total, "dummies_added": sum(add), "deferred_real": _size(kept, "r"), "deferred_dummy": _size(kept, "d"),
        "cut_real": _size(cut, "r"), "cut_dummy": _size(cut, "d"), "shortfall": short, "negative_targets": negative, "head_rows": sum(map(_size, heads)),
    }


SEGMENTS = "epoch int, update_no int, lo int, hi int, index_bin int, pos0 long, own_bin int, is_real boolean, first long, n long"
COSTS = "epoch int, update_no int, lo int, hi int, secure_rows long, dummies_added long, deferred_real long, deferred_dummy long, cut_real long, cut_dummy long, shortfall long, negative_targets long, head_rows long"


def simulate(cfg: EngineConfig, new: dict[int, list[int]], estimates: dict[int, list[int]], state: State | None = None) -> tuple[list[tuple], list[tuple]]:
    """(segments, costs) of all updates of one epoch, as rows without the epoch. state: what earlier epochs left."""
    state, segments, costs = state or State(), [], []
    for c in sorted(new):
        made = step(state, cfg, c, new[c], estimates[c])
        pos = 0
        for k, runs in enumerate(made["store"]):
            for own, kind, first, n in runs:
                segments.append((c, made["lo"], made["hi"], k, pos, own, kind == "r", first, n))
                pos += n
        costs.append(tuple(v for name, v in made.items() if name != "store"))
    return segments, costs


def _epoch_inputs(pdf: pd.DataFrame, m: int) -> tuple[dict, dict]:
    pdf = pdf.sort_values(["update_no", "bin"])
    update, count = np.unique(pdf["update_no"].to_numpy(), return_counts=True)
    if (count != m).any():
        raise ValueError("a block without a count for every bin")
    rows = lambda name: dict(zip(update.tolist(), pdf[name].to_numpy().reshape(-1, m).tolist()))
    return rows("cnt"), rows("est")


def plan(leaf: DataFrame, synopsis: DataFrame, cfg: EngineConfig, size: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(segments, costs): every root store ever made. leaf: (update_no, bin, cnt); synopsis: (hi, bin, est), a fresh tree for each epoch. size: updates of an epoch, cfg.max_updates unless given.

    The stores of an epoch stay as they are when it ends; its deferred buffer, ranks and serials go on in the next. So all epochs
    are one task, with T * m small rows in it.
    """
    size = size or cfg.max_updates
    both = leaf.join(synopsis.select(F.col("hi").alias("update_no"), "bin", "est"), ["update_no", "bin"])
    both = both.withColumn("epoch", F.floor((F.col("update_no") - 1) / size).cast("int")).withColumn("update_no", (F.pmod(F.col("update_no") - 1, F.lit(size)) + 1).cast("int"))

    def run(want: int):
        def one(pdf: pd.DataFrame) -> pd.DataFrame:
            if not len(pdf):
                return pd.DataFrame(columns=[c.split()[0] for c in (SEGMENTS, COSTS)[want].split(", ")])
            state, made = State(), []
            for epoch, own in pdf.groupby("epoch"):
                state.stores = {}
                made += [(int(epoch), *row) for row in simulate(cfg, *_epoch_inputs(own, cfg.m), state)[want]]
            return pd.DataFrame(made, columns=[c.split()[0] for c in (SEGMENTS, COSTS)[want].split(", ")])

        return one

    grouped = both.groupBy()
    return grouped.applyInPandas(run(0), SEGMENTS), grouped.applyInPandas(run(1), COSTS)


def _node(segments: DataFrame) -> list[str]:
    return [c for c in ("epoch", "lo", "hi") if c in segments.columns]


def lay_out(ranked: DataFrame, segments: DataFrame) -> DataFrame:
    """Real rows (bin, rank, ...) with (epoch where segments have one, lo, hi, index_bin, pos) of the stores that hold them. The join is on bin and cells of ranks, and never a range join."""
    spans = segments.where("is_real").select(F.col("own_bin").alias("bin"), *_node(segments), "index_bin", "pos0", "first", (F.col("first") + F.col("n")).alias("last"))
    met = cell_join(ranked, "rank", spans, "first", "last", ["bin"])
    return met.withColumn("pos", F.col("pos0") + F.col("rank") - F.col("first")).drop("pos0", "first", "last")


def lay_out_dummies(segments: DataFrame) -> DataFrame:
    """(epoch where segments have one, lo, hi, index_bin, pos, bin, serial) of dummies, from their runs."""
    one = segments.where("not is_real").withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)))
    return one.select(*_node(segments), "index_bin", (F.col("pos0") + F.col("k")).alias("pos"), F.col("own_bin").alias("bin"), (F.col("first") + F.col("k")).alias("serial"))


def live(spark: SparkSession, segments: DataFrame, cover: list[tuple[int, int]]) -> DataFrame:
    nodes = spark.createDataFrame([(int(a), int(b)) for a, b in cover], "lo int, hi int")
    return segments.join(F.broadcast(nodes), ["lo", "hi"])  # a logarithm of the updates many
