"""Runs of many updates: work that must not grow with their square, trees as long as the SQL's, exact quantiles, public tables over given rows."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from test_catalogue import _rows
from tidemark import catalogue
from tidemark import catalogue_sql as Q
from tidemark.config import BinSpec, EngineConfig
from tidemark.functions import intervals as I
from tidemark.functions import privacy
from tidemark.operators import metrics
from tidemark.operators import query
from tidemark.operators import synopsis as S
from tidemark.plans import planner


def _random_leaf(spark, updates, m, seed=4):
    rng = np.random.default_rng(seed)
    return spark.createDataFrame([(c, k, int(rng.integers(0, 9))) for c in range(1, updates + 1) for k in range(m)], "update_no long, bin int, cnt long")


def test_epochs_are_one_plan(spark):
    """the plan is as long for twenty epochs as for two; each epoch has its own tree and noise."""
    cfg = EngineConfig(seed=1, max_updates=3, bins=BinSpec.identity(0, 1))
    leaf = _random_leaf(spark, 58, 2).cache()
    plans = [S.epoch_synopses(leaf, cfg, k)._jdf.queryExecution().optimizedPlan().toString().count("\n") for k in (6, 58)]
    assert plans[0] == plans[1]
    for changes in ({}, {"mechanism": "prefix"}, {"mechanism": "bin_tree"}, {"boost": False}):
        one = cfg.but(**changes)
        got = {(r.lo, r.hi, r.bin): tuple(r)[4:] for r in S.epoch_synopses(leaf.where("update_no <= 8"), one, 8).collect()}
        want = {}
        for e in range(3):
            own = leaf.where(F.col("update_no").between(e * 3 + 1, min(8, e * 3 + 3))).withColumn("update_no", F.col("update_no") - e * 3)
            want |= {(r.lo + e * 3, r.hi + e * 3, r.bin): tuple(r)[4:] for r in S.from_leaf(own, one.in_epoch(e), min(3, 8 - e * 3)).collect()}
        assert got == want


def _deferred_runs(cfg, updates):
    rng = np.random.default_rng(2)
    state = planner.State()
    for c in range(1, updates + 1):
        new = rng.integers(0, 20, cfg.m).tolist()
        planner.step(state, cfg, c, new, [max(0, n + int(rng.integers(-6, 7))) for n in new])
    return len(state.deferred)


def test_a_leafs_waiting_dummies_are_few_runs(spark):
    """dummies by the synopsis rule wait for ever; they stay one run for each bin, not one more with each update."""
    cfg = EngineConfig(seed=1, height=1, bins=BinSpec.identity(0, 9), dummy_rule="synopsis", spill=False)
    assert _deferred_runs(cfg, 200) <= 2 * cfg.m


def test_fetches_count_each_store_once(spark):
    """a span of updates for each root gives what a row for each live root and update gives, with a tree and with blocks alone."""
    for height in (None, 1):
        cfg = EngineConfig(seed=1, height=height, max_updates=16, p=0.3, bins=BinSpec.identity(0, 3))
        leaf = _random_leaf(spark, 13, 4).cache()
        segments = planner.plan(leaf, S.from_leaf(leaf, cfg, 13), cfg)[0].cache()
        q = query.range_queries(spark, 4)
        got = sorted(map(tuple, query.fetch_counts(segments, I.live_spans(spark, 13, 2, cfg.levels), q).collect()))
        want, asked, runs = [], q.collect(), segments.collect()
        for c in range(1, 14):
            live = set(I.cover_nodes(c, 2, cfg.levels))
            for one in asked:
                met = [r for r in runs if (r.lo, r.hi) in live and one.bin_lo <= r.index_bin <= one.bin_hi]
                real = [r for r in met if r.is_real]
                want.append((c, one.query_id, sum(r.n for r in met), sum(r.n for r in real), sum(r.n for r in real if one.bin_lo <= r.own_bin <= one.bin_hi)))
        assert got == sorted(want)
        some = I.covers(spark, 13, 2, cfg.levels).where("c in (2, 5, 13)")
        assert sorted(map(tuple, query.fetch_counts(segments, some, q).collect())) == [r for r in sorted(want) if r[0] in (2, 5, 13)]


def test_a_leafs_buffer_is_few_runs_when_rows_slide(spark):
    """the same with the bound rule's dummies, which fill other bins too."""
    assert _deferred_runs(EngineConfig(seed=1, height=1, bins=BinSpec.identity(0, 9)), 200) <= 2 * 10


@pytest.fixture(scope="module")
def long(tmp_path_factory, sf):
    """The smallest events, lines and orders with keys that go on, for 300 and 1,100 blocks: more than a tree of the budget's levels has."""
    folder, con = tmp_path_factory.mktemp("long"), duckdb.connect()
    for table, key, n, step in (("events", "event_id", 150, 1000), ("lineitem", "l_orderkey", 184, 10**6), ("orders", "o_orderkey", 3, 10**6)):
        con.execute(f"COPY (SELECT t.* REPLACE (t.{key} + n.range * {step} AS {key}) FROM range({n}) n, '{sf}/{table}.parquet' t ORDER BY {key}) TO '{folder}/{table}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{folder}/{table}.parquet'")
    return str(folder), con


LONGER = [
    "bin_index_E",  # F5
    "consistent_tree_E",  # F6
    "count_error_range_tail_E",  # F7
    "count_error_tail_E",  # F8
    "derived_aggregates_E",  # F9
    "epsilon_sweep_E",  # F11
    "error_profile_E",  # F12
    "error_relative_E",  # F13
    "lengthened_E",  # F14
    "noisy_nodes_E",  # F15
    "noisy_nodes_L",  # F16
    "point_counts_E",  # F17
    "prepared_view_E",  # F18
]


@pytest.mark.parametrize("name", LONGER)
def test_longer_runs_than_the_budgets_equal_sql(spark, long, name):
    folder, con = long
    got, want = catalogue.queries()[name](spark, folder).toPandas(), con.execute(catalogue.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and _rows(got + 0) == _rows(want + 0)  # a zero has no sign


def test_consistent_values_have_the_sqls_zeros(spark, long):
    """bit for bit, a zero's sign included; and the plan has as many joins for a tree of eleven levels as for one of two."""
    folder, con = long
    got, want = catalogue.queries()["consistent_tree_E"](spark, folder).toPandas(), con.execute(catalogue.oracle_sql()["consistent_tree_E"]).df()
    assert _rows(got) == _rows(want) and "-0.0" in {repr(v) for v in got["value"]}
    cfg = EngineConfig(seed=1, tree=11, bins=BinSpec.identity(0, 1))
    nodes = S.noisy_histograms(S.node_histograms(_random_leaf(spark, 9, 2), cfg, 9), cfg).cache()
    joins = [S.consistent_tree(nodes, cfg, k)._jdf.queryExecution().optimizedPlan().toString().count("Join ") for k in (3, 1024)]
    assert joins[0] == joins[1] <= 2


def test_consistent_values_need_no_broadcast(spark, long):
    """a file of averages that is small enough to be broadcast may not be small on the driver; the query has all rows where nothing above 100 kB may be broadcast."""
    folder, con = long
    limit = "spark.sql.maxBroadcastTableSize"
    spark.conf.set(limit, "100k")
    try:
        got = catalogue.queries()["consistent_tree_E"](spark, folder).toPandas()
    finally:
        spark.conf.unset(limit)
    assert _rows(got) == _rows(con.execute(catalogue.oracle_sql()["consistent_tree_E"]).df())


def test_no_block_is_lost_past_the_largest_nodes(spark):
    """roots of the highest level stay live side by side, so that answers go on over all blocks."""
    cfg = EngineConfig(seed=1, tree=3, bins=BinSpec.identity(0, 1))
    leaf = _random_leaf(spark, 21, 2).cache()
    view = query.prepared(spark, S.from_leaf(leaf, cfg.but(max_updates=4), 21), cfg.but(max_updates=4), 21)
    total, want = 0, []
    for c, n in sorted((r.update_no, r.n) for r in leaf.groupBy("update_no").agg(F.sum("cnt").alias("n")).collect()):
        total += n
        want.append((c, total))
    assert sorted((r.c, r.true_upto) for r in view.where("bin = 1").collect()) == want


def test_a_lengthened_run_goes_on_where_its_sql_loses_blocks(spark, sf, tmp_path):
    """equal to the SQL up to update 2,047; from 2,048 on, where the SQL has no row and then only the later blocks, equal to the nodes that tile all updates."""
    con = duckdb.connect()
    con.execute(f"COPY (SELECT t.* REPLACE (t.event_id + n.range * 1000 AS event_id) FROM range(345) n, '{sf}/events.parquet' t) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    got = {r.c: (r.queries, r.abs_error) for r in catalogue.queries()["lengthened_E"](spark, str(tmp_path)).collect()}
    want = {c: rest for c, *rest in con.execute(catalogue.oracle_sql()["lengthened_E"]).fetchall()}
    assert sorted(got) == list(range(1, 2071)) and 2048 not in want and all(got[c] == tuple(want[c]) for c in range(1, 2048))
    con.execute("CREATE TABLE live (c BIGINT, lo BIGINT, hi BIGINT)")
    con.executemany("INSERT INTO live VALUES (?, ?, ?)", [(c, *n) for c in range(2047, 2071) for n in I.cover_nodes(c, 2, catalogue.TREE)])
    tiled = con.execute(
        "WITH " + Q.noisy(catalogue._LONG, catalogue.EVENTS.scale) + """, root AS (SELECT DISTINCT lo, hi, 2 * (hi - lo + 1) - 1 AS den FROM live
        ), est AS (SELECT r.lo, r.hi, n.bin, floor((2 * sum((n.hi - n.lo + 1) * n.noisy) + r.den) / (2.0::DOUBLE * r.den)) - sum(n.true_cnt) FILTER (WHERE n.level = 1) AS error FROM root r JOIN noisy n ON n.lo >= r.lo AND n.hi <= r.hi GROUP BY r.lo, r.hi, r.den, n.bin
        ) SELECT c, count(*), CAST(sum(abs(error)) AS BIGINT) FROM (SELECT c, bin, sum(error) AS error FROM live JOIN est USING (lo, hi) GROUP BY c, bin) GROUP BY c"""
    ).fetchall()
    assert {c: tuple(rest) for c, *rest in tiled} == {c: got[c] for c in range(2047, 2071)}


def test_what_a_longer_tree_spends_is_told():
    """The scale stays that of the budget; a run of more levels spends more than epsilon, and says so."""
    cfg = EngineConfig(seed=1)
    assert (cfg.levels, cfg.scale, cfg.d) == (8, 8.0, 56) and (catalogue.EVENTS.levels, catalogue.EVENTS.scale, catalogue.EVENTS.d) == (11, 8.0, 56)
    assert privacy.total_epsilon(cfg) == 1 and privacy.total_epsilon(catalogue.EVENTS) == 11 / 8


def test_quantile_edges_are_exact(spark):
    """the value at place ceil(i n / m), whatever the number of rows, copies and nulls."""
    values = [(i * 7919) % 400_009 for i in range(400_009)]
    rows = spark.createDataFrame([(float(v),) for v in values] + [(None,)] * 3, "v double").repartition(7)
    assert BinSpec.quantiles(rows, "v", 10).points == tuple(float(-(-i * 400_009 // 10) - 1) for i in range(1, 10))
    few = spark.createDataFrame([(1.0,)] * 5 + [(2.0,)] * 4 + [(7.0,)], "v double")
    assert BinSpec.quantiles(few, "v", 10).points == (1.0, 2.0, 7.0)[:2]


OF_TABLES = [
    "cover_nodes_all",  # F22
    "path_nodes_all",  # F28
    "absorbed_roots_all",  # F19
    "subtree_size",  # F30
    "noise_joint",  # F26
    "noise_per_server",  # F27
    "noise_geometric",  # F25
    "noise_bound_table",  # F23
    "noise_bound_two_draws",  # F24
    "predicate_forms_O",  # F29
    "comparators_table",  # F21
    "budget_table",  # F20
]


@pytest.mark.parametrize("name", OF_TABLES)
def test_public_tables_follow_the_given_rows(spark, long, sf, name):
    """F19 to F30: equal to the SQL over a long run, and other rows give another result."""
    folder, con = long
    got, want = catalogue.queries()[name](spark, folder).toPandas(), con.execute(catalogue.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and _rows(got + 0 if name != "budget_table" else got) == _rows(want + 0 if name != "budget_table" else want)
    assert _rows(got) != _rows(catalogue.queries()[name](spark, sf).toPandas())


def test_comparators_of_any_number(spark):
    """numbers that no block of the events has."""
    ns = (1, 2, 3, 8, 1000, 1024, 26_099, 145_920)
    got = spark.createDataFrame([(n,) for n in ns], "n int").select("n", metrics.comparators(F.col("n")).alias("c")).collect()
    assert {r.n: r.c for r in got} == {n: metrics.comparator_count(n) for n in ns}
