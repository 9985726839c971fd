"""Registered queries against their SQL on the smallest tables."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from tidemark import catalogue

SQL = catalogue.oracle_sql()
SOME = [
    "encode_equal_width_E", "blocks_volume_E", "pad_uploads_E", "share_histogram_E", "cover_nodes_all", "noisy_nodes_E", "synopsis_boosted_E", "synopsis_b3_E", "fit_to_bins_spill_E", "leaf_plan_deferred_E",
    "range_counts_E", "scan_fetch_E", "error_profile_E", "theory_variance_table", "copy_fetch_L", "view_synopsis_CO", "stream_ingest_E", "volume_blocks_rows_L", "patch_store_E", "rebuild_store_E",
    "store_rows_E", "fetch_rows_E", "exact_fetch_E", "range_fetch_E", "record_error_full_E", "epochs_E", "consistent_tree_E", "query_cost_E", "joint_fetch_E", "epsilon_sweep_measures_E", "leak_ledger_E",
]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


def _rows(df):
    df = df[sorted(df.columns)]
    return sorted((tuple(None if v is None or v != v else str(v) if not isinstance(v, (int, float)) else repr(float(v)) for v in r) for r in df.itertuples(index=False)), key=repr)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, con, sf, name):
    got, want = catalogue.queries()[name](spark, sf).toPandas(), con.execute(SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and _rows(got) == _rows(want)


def test_entry_and_names(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 40 and all(r.fetched >= r.reals for r in rows)
    assert set(catalogue.oracle_sql()) <= set(catalogue.queries()) <= set(entry.queries())


def test_shapes_of_errors(spark, sf):
    """Scan is far above leaf and tree; errors of ranges are above those of points."""
    total = lambda name: sum(r.abs_error / r.queries for r in catalogue.queries()[name](spark, sf).collect())
    scan, leaf, tree, wide = (total(f"count_error_{n}_E") for n in ("scan", "leaf", "tail", "range_tail"))
    assert scan > 5 * leaf and scan > 5 * tree and wide > tree


def test_every_event_has_its_update(spark, con, sf):
    got, want = catalogue.queries()["asof_query_log_E"](spark, sf).toPandas(), con.execute(SQL["asof_query_log_E"]).df()
    assert _rows(got) == _rows(want) and len(got) == spark.read.parquet(f"{sf}/events.parquet").count()
