"""Synopses against direct computation."""

import numpy as np
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions import intervals as I
from tidemark.operators import query
from tidemark.operators import synopsis as S

CFG = EngineConfig(seed=1, bins=BinSpec.identity(0, 3), max_updates=16)


def _rows(spark, updates=9, seed=3):
    rng = np.random.default_rng(seed)
    return spark.createDataFrame([(int(c), int(b)) for c in range(1, updates + 1) for b in rng.integers(0, 4, 20)], "update_no long, bin int")


def _boost(node, values, b):
    """The recursive form of the bottom-up average."""
    lo, hi = node
    n = hi - lo + 1
    if n == 1:
        return float(values[node])
    size, height = n // b, round(np.log(n) / np.log(b)) + 1
    kids = sum(_boost((lo + i * size, lo + (i + 1) * size - 1), values, b) for i in range(b))
    w = (b**height - b ** (height - 1)) / (b**height - 1)
    return w * values[node] + (1 - w) * kids


def test_boost_is_the_recursive_average(spark):
    for b in (2, 3):
        cfg = CFG.but(branching=b)
        noisy = S.noisy_histograms(S.node_histograms(S.leaf_histograms(_rows(spark), cfg, 9), cfg, 9), cfg)
        values = {}
        for r in noisy.collect():
            values.setdefault(r.bin, {})[(r.lo, r.hi)] = r.noisy
        for r in S.boosted(noisy, cfg, 9).collect():
            assert abs(r.num / r.den - _boost((r.lo, r.hi), values[r.bin], b)) < 1e-9
            assert r.est == np.floor(r.num / r.den + 0.5)


def test_without_noise_everything_is_exact(spark):
    nodes = S.node_histograms(S.leaf_histograms(_rows(spark), CFG, 9), CFG, 9).withColumn("noise", F.lit(0).cast("long")).withColumn("noisy", F.col("true_cnt"))
    assert S.boosted(nodes, CFG, 9).where("est <> true_cnt").count() == 0
    tree = S.consistent_tree(nodes, CFG, 9).join(nodes, ["lo", "hi", "level", "bin"])
    assert tree.count() == nodes.count() and tree.where("abs(value - true_cnt) > 1e-9").count() == 0


def test_consistent_tree_adds_up(spark):
    cfg = CFG
    noisy = S.noisy_histograms(S.node_histograms(S.leaf_histograms(_rows(spark, 8), cfg, 8), cfg, 8), cfg)
    v = {(r.lo, r.hi, r.bin): r.value for r in S.consistent_tree(noisy, cfg, 8).collect()}
    for (lo, hi, b), x in v.items():
        if hi > lo:
            mid = (lo + hi) // 2
            assert abs(x - v[lo, mid, b] - v[mid + 1, hi, b]) < 1e-6


def test_zero_bins_and_empty_input(spark):
    empty = spark.createDataFrame([], "update_no long, bin int")
    assert S.leaf_histograms(empty, CFG, 2).agg(F.sum("cnt"), F.count("*")).first()[:] == (0, 8)
    one = spark.createDataFrame([(1, 2)] * 5, "update_no long, bin int")
    assert {r.bin: r.cnt for r in S.leaf_histograms(one, CFG, 1).collect()} == {0: 0, 1: 0, 2: 5, 3: 0}
    mixed = spark.createDataFrame([(1, 2, True), (1, 2, False)], "update_no long, bin int, is_real boolean")
    assert S.leaf_histograms(mixed, CFG, 1).where("bin = 2").first().cnt == 1


def test_mechanisms_centre_on_the_truth(spark):
    for mechanism in ("bin_tree", "prefix"):
        cfg = CFG.but(mechanism=mechanism, epsilon=1000.0)
        off = S.noisy_histograms(S.node_histograms(S.leaf_histograms(_rows(spark), cfg, 9), cfg, 9), cfg).agg(F.max(F.abs(F.col("noisy") - F.col("true_cnt")))).first()[0]
        assert off <= 2


def test_range_counts_by_cdf_equal_sums(spark):
    made = S.synopses(_rows(spark), CFG, 9)
    view = query.prepared(spark, made, CFG, 9)
    ranges = query.range_queries(spark, 4, None)
    a = {(r.c, r.query_id): (r.answer, r.exact) for r in query.count_query(view, ranges).collect()}
    bins = ranges.select("query_id", F.explode(F.sequence("bin_lo", "bin_hi")).alias("bin"))
    b = {(r.c, r.query_id): (r.answer, r.exact) for r in query.count_bins(view, bins).collect()}
    assert a == b and len(a) == 90
    live = {(r.lo, r.hi): r.est for r in made.where("bin = 1").collect()}
    for r in view.where("bin = 1").collect():
        assert r.est == sum(live[n] for n in I.cover_nodes(r.c))


def test_epochs_are_fresh_trees_over_disjoint_rows(spark):
    cfg = CFG.but(max_updates=3)
    rows = _rows(spark, 8)
    got = {(r.lo, r.hi, r.bin): (r.true_cnt, r.est) for r in S.epoch_synopses(S.leaf_histograms(rows, cfg, 8), cfg, 8).collect()}
    assert {(a, b) for a, b, _ in got} == {(1, 1), (1, 2), (3, 3), (4, 4), (4, 5), (6, 6), (7, 7), (7, 8)}
    alone = S.synopses(rows.where("update_no between 4 and 6").withColumn("update_no", F.col("update_no") - 3), cfg.but(seed="1/1"), 3)
    assert all(got[r.lo + 3, r.hi + 3, r.bin] == (r.true_cnt, r.est) for r in alone.collect())
    live = [(1, 2), (3, 3), (4, 5), (6, 6), (7, 8)]
    assert sum(got[a, b, k][0] for a, b in live for k in range(4)) == 160
