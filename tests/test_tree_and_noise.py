"""Laws of the tree of updates, noise and its bounds, weights, budgets."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions import intervals as I
from tidemark.functions import noise as N
from tidemark.functions import privacy


def test_eighth_update():
    assert I.path_nodes(8) == [(8, 8), (7, 8), (5, 8), (1, 8)]
    assert I.absorbed_roots(8) == [(7, 7), (5, 6), (1, 4)]
    assert len(I.subtree_nodes(8)) == 15
    assert I.cover_nodes(7) == [(1, 4), (5, 6), (7, 7)]


def test_ninth_update_of_a_ternary_tree():
    assert I.path_nodes(9, 3) == [(9, 9), (7, 9), (1, 9)]
    assert I.absorbed_roots(9, 3) == [(8, 8), (7, 7), (4, 6), (1, 3)]
    assert len(I.subtree_nodes(9, 3)) == 13


def test_height_one():
    assert I.root_of(8, 2, 1) == (8, 8) and I.absorbed_roots(8, 2, 1) == [] and len(I.cover_nodes(8, 2, 1)) == 8


@given(st.integers(1, 3000), st.integers(2, 5))
def test_laws(i, b):
    lo, hi = I.root_of(i, b)
    covered = sorted([*I.absorbed_roots(i, b), (i, i)])
    assert [x for a, z in covered for x in range(a, z + 1)] == list(range(lo, hi + 1))
    tiles = I.cover_nodes(i, b)
    assert [x for a, z in tiles for x in range(a, z + 1)] == list(range(1, i + 1))
    digits, n = 0, i
    while n:
        digits, n = digits + n % b, n // b
    assert len(tiles) == digits
    assert all(I.root_of(z, b) == (a, z) for a, z in tiles)


def test_relations_match_functions(spark):
    for b, levels in ((2, None), (3, None), (2, 1), (2, 3)):
        top = levels or 64
        rows = I.nodes_df(spark, 40, b, levels).collect()
        assert {(r.lo, r.hi) for r in rows if r.is_root} == {I.root_of(i, b, top) for i in range(1, 41)}
        got = {}
        for r in I.covers(spark, 40, b, levels).collect():
            got.setdefault(r.c, []).append((r.lo, r.hi))
        assert {c: sorted(v) for c, v in got.items()} == {c: I.cover_nodes(c, b, top) for c in range(1, 41)}


@settings(deadline=None, max_examples=30)
@given(st.integers(2, 4), st.integers(1, 5))
def test_weights_of_a_leafs_nodes_sum_to_one(k, levels):
    assert math.isclose(sum((k**j - k ** (j - 1)) / (k**levels - 1) for j in range(1, levels + 1)), 1)


def test_noise_moments_and_tails(spark):
    one = EngineConfig(seed=1)
    two = one.but(noise_mode="per_server")
    rows = spark.range(20_000).select(N.draw(one, "t", F.col("id")).alias("a"), N.draw(two, "t", F.col("id")).alias("b"), N.draw(one.but(noise_shape="geometric"), "t", F.col("id")).alias("g")).toPandas()
    assert abs(rows.a.var() / (2 * 64 + 1 / 12) - 1) < 0.08 and abs(rows.b.var() / (4 * 64) - 1) < 0.08 and abs(rows.a.mean()) < 0.4
    assert abs((rows.a.abs() >= N.one_draw_bound(0.05, 8)).mean() - 0.05) < 0.01
    assert abs((rows.b.abs() >= N.two_draw_bound(0.05, 8)).mean() - 0.05) < 0.01
    assert abs(rows.g.mean()) < 0.5 and 90 < rows.g.var() < 160


def test_bounds_and_budgets():
    assert math.isclose(N.one_draw_bound(0.001, 1), 6.907755, abs_tol=1e-6)
    cfg = EngineConfig(seed=1)
    assert (cfg.levels, cfg.scale, cfg.d) == (8, 8.0, 56)
    assert cfg.but(height=1).d == 7 and cfg.but(height_rule="log").d == 53
    assert privacy.total_epsilon(cfg) <= cfg.epsilon and math.isclose(privacy.privacy_loss(cfg, "user", 3), 3)
    assert privacy.total_epsilon(EngineConfig(seed=1, max_updates=8, height_rule="log")) > 1  # the looser rule spends more
    assert EngineConfig(seed=1, max_updates=200).epoch_of(201) == (1, 1)
    assert EngineConfig(seed=None).seed != EngineConfig(seed=None).seed
    with pytest.raises(ValueError):
        EngineConfig(strategy="other")


def test_binning(spark):
    df = spark.createDataFrame([(-5.0,), (0.0,), (12.4,), (12.5,), (499.9,), (560.2,), (None,)], "v double")
    got = [r[0] for r in df.select(BinSpec.equal_width(0, 500, 40).encode(F.col("v"))).collect()]
    assert got == [0, 0, 0, 1, 39, 39, None]
    assert [r[0] for r in df.select(BinSpec.edges(0.0, 100.0).encode(F.col("v"))).collect()] == [0, 1, 1, 1, 2, 2, None]
    words = spark.createDataFrame([("a",), ("b",), ("x",), (None,)], "v string")
    assert [r[0] for r in words.select(BinSpec.ordinal("a", "b", "c").encode(F.col("v"))).collect()] == [0, 1, 2, None]
    q = BinSpec.quantiles(spark.range(1000).select(F.col("id").cast("double").alias("v")), "v", 4)
    assert np.allclose(q.points, [249, 499, 749], atol=3)


def test_the_ledger_refuses_to_overspend():
    ledger = privacy.LeakLedger(1.0)
    ledger.record(1, "synopsis", 40, 0.75)
    ledger.record(2, "synopsis", 40, 1.0)
    with pytest.raises(ValueError, match="spend"):
        ledger.record(1, "synopsis", 40, 0.5)
    assert len(ledger.rows) == 2
