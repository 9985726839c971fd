"""Uploads, shares, several attributes and tables, streaming pieces, SQL surface, sources."""

import time

import pytest
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions import sharing, udfs
from tidemark.operators import baselines, blocks, joint, metrics, query, views
from tidemark.operators.ranks import cell_join, sharded_rank
from tidemark.plans import sqlapi
from tidemark.plans.engine import GrowingEngine
from tidemark.sources import sealed, tables
from tidemark.streaming import ingest


def test_sharded_rank_with_ties_keys_and_nulls(spark):
    rows = [(k, v) for k in (None, "a", "b") for v in (5, 3, 3, None, 1)] + [("hot", i) for i in range(500)]
    df = spark.createDataFrame(rows, "k string, v int").withColumn("id", F.monotonically_increasing_id())
    got = sharded_rank(df, [F.col("v").asc_nulls_first(), F.col("id")], ["k"]).collect()
    by = {}
    for r in got:
        by.setdefault(r.k, []).append((r.rank, (r.v is not None, r.v or 0)))
    for key, ranks in by.items():
        ranks.sort()
        assert [r for r, _ in ranks] == list(range(len(ranks))) and [v for _, v in ranks] == sorted(v for _, v in ranks), key
    assert len(got) == len(rows)


def test_ranks_beside_columns_of_any_name(spark):
    df = spark.range(50).select((F.col("id") % 3).alias("_k_"), F.col("id").alias("_at"), (-F.col("id")).alias("_number"), F.lit("x").alias("_before"))
    got = {r._at: (r.place, r._number, r._before) for r in sharded_rank(df, ["_number"], ["_k_"], "place", chunks=4).collect()}
    assert got == {i: (len([j for j in range(50) if j % 3 == i % 3 and j > i]), -i, "x") for i in range(50)}


def test_cell_join(spark):
    rows = spark.range(5000).select(F.lit(1).alias("k"), F.col("id").alias("at"))
    spans = spark.createDataFrame([(1, 10, 20, "a"), (1, 1000, 3100, "b"), (2, 0, 5000, "c"), (1, 30, 30, "d")], "k int, low long, high long, name string")
    got = {r.name: r["count"] for r in cell_join(rows, "at", spans, "low", "high", ["k"]).groupBy("name").count().collect()}
    assert got == {"a": 10, "b": 2100}


def test_padding_never_drops_and_never_tells(spark):
    df = spark.createDataFrame([(1, 1, i) for i in range(7)] + [(1, 3, 100), (2, 2, 200)], "owner int, slot int, id long")
    out = blocks.pad_uploads(df, "owner", "slot", 3, "id", df.select("owner").distinct().crossJoin(df.select("slot").distinct()))
    by = {(r.owner, r.slot_no): (r.n, r.r) for r in out.groupBy("owner", "slot_no").agg(F.count("*").alias("n"), F.count_if("is_real").alias("r")).collect()}
    assert all(n == 3 for n, _ in by.values())
    assert [by[1, k][1] for k in (1, 2, 3)] == [3, 3, 2]
    assert sorted(r.id for r in out.where("is_real").collect()) == sorted(r.id for r in df.collect())


def test_triggers(spark):
    df = spark.range(10).select("id", (F.lit("2024-01-01").cast("timestamp") + F.make_interval(hours=F.col("id").cast("int"))).alias("ts"))
    assert [r.update_no for r in blocks.assign_updates(df, blocks.Timer("ts", 4 * 3600)).orderBy("id").collect()] == [1] * 4 + [2] * 4 + [3] * 2
    assert [r.update_no for r in blocks.assign_updates(df, blocks.Volume(3, ("id",))).orderBy("id").collect()] == [1, 1, 1, 2, 2, 2, 3, 3, 3, 4]
    ends = blocks.noisy_ends(df, blocks.NoisyVolume(3, 50.0, "id")).orderBy("id").collect()
    assert [r.update_no for r in ends] == sorted(r.update_no for r in ends) and 2 <= ends[-1].update_no <= 5
    with pytest.raises(TypeError):
        blocks.assign_updates(df, object())


def test_shares(spark):
    df = spark.createDataFrame([(1, 5), (2, 0), (3, (1 << 32) - 1)], "id long, v long")
    want = {1: 5, 2: 0, 3: (1 << 32) - 1}
    for kind in ("sum", "xor"):
        a, b = sharing.split_shares(df, "id", ["v"], kind)
        assert {r.id: r.v for r in sharing.join_shares(a, b, "id", ["v"], kind).collect()} == want
        assert {r.id: r.v for r in a.collect()} != want and {r.id: r.v for r in b.collect()} != want
    a, b = sharing.split_shares(df, "id", ["v"], seed=None)
    c, _ = sharing.split_shares(df, "id", ["v"], seed=None)
    assert {r.id: r.v for r in sharing.join_shares(a, b, "id", ["v"]).collect()} == want and a.collect() != c.collect()
    s = [sharing.sum_shares(x, [], ["v"]).withColumn("id", F.lit(0)) for x in (a, b)]
    assert sharing.join_shares(*s, "id", ["v"]).first().v == sum(want.values()) % sharing.RING


def test_joint(spark):
    df = spark.createDataFrame([(i % 2, i % 3, i % 2) for i in range(60)], "a int, b int, c int")
    cfg = EngineConfig(seed=1, epsilon=1e6)
    parts = joint.marginals(df, [["a", "b"], ["c"]], {"a": 2, "b": 3, "c": 2}, cfg)
    est = {(r.a, r.b, r.c): r.est for r in joint.full_domain([(["a", "b"], parts[0]), (["c"], parts[1])]).collect()}
    assert all(abs(v - 5) < 1e-6 for v in est.values()) and len(est) == 12
    chained = joint.marginals(df, [["a", "b"], ["a", "c"]], {"a": 2, "b": 3, "c": 2}, cfg)
    ipf = {(r.a, r.b, r.c): r.est for r in joint.full_domain([(["a", "b"], chained[0]), (["a", "c"], chained[1])], "ipf", 2).collect()}
    assert all(abs(v - (10 if k[0] == k[2] else 0)) < 1e-6 for k, v in ipf.items())
    code, spec = joint.encode_joint([F.col("a"), F.col("b")], [2, 3])
    assert sorted({r[0] for r in df.select(code).collect()}) == list(range(6)) and spec.m == 6
    rows = df.withColumn("id", F.monotonically_increasing_id())
    store = joint.JointStore.build(rows, [["a", "b"], ["c"]], {"a": 2, "b": 3, "c": 2}, cfg, ["id"])
    copy, n = store.choose({"b": [0], "c": [0]})
    assert copy.attributes == ["a", "b"] and n == 20
    got = store.fetch({"b": [0], "c": [0]})
    assert got.count() == 20 and got.where("matches").count() == 10 and all(c.rows.where("is_real").count() == 60 and c.waiting.where("is_real").count() == 0 for c in store.copies)
    assert [r.end_pos for r in copy.index.orderBy("bin").collect()] == [10, 20, 30, 40, 50, 60]
    noisy = joint.JointStore.build(rows, [["a", "b"], ["c"]], {"a": 2, "b": 3, "c": 2}, cfg.but(epsilon=1.0), ["id"])
    for c in noisy.copies:  # a bin has as many rows as was released, or all that there are with its dummies
        want = {r.bin: min(r.end_pos - r.start_pos, 14 + (10 if len(c.attributes) == 2 else 30)) for r in c.index.collect()}
        assert {r.bin: r["count"] for r in c.rows.groupBy("bin").count().collect()} == {b: n for b, n in want.items() if n}
    with pytest.raises(ValueError):
        store.fetch({"z": [0]})


def test_views(spark):
    df = spark.createDataFrame([(1, i) for i in range(5)] + [(2, 0)], "k int, v int")
    assert sorted(map(tuple, views.bounded_view(df, "k", 2, order=["v"]).collect())) == [(1, 0), (1, 1), (2, 0)]
    assert views.bounded_view(df, "k", 2, "drop").count() == 1
    with pytest.raises(ValueError):
        views.bounded_view(df, "k", 2, "other")


def test_scan_baseline_rows_and_counts_agree(spark):
    rows = spark.createDataFrame([(1, b, 10 * b + i) for b in range(3) for i in range(4)], "update_no long, bin int, event_id long")
    cfg = EngineConfig(seed=1, bins=BinSpec.identity(0, 2), max_updates=1, epsilon=1.0)
    from tidemark.operators import synopsis as S

    leaf = S.leaf_histograms(rows, cfg, 1)
    q = query.point_queries(spark, 3)
    counted = {r.query_id: (r.rows, r.reals) for r in baselines.scan_fetch_counts(baselines.scan_counts(leaf, q, cfg, "point"), leaf).collect()}
    for k in range(3):
        got = baselines.scan_fetch(rows, (k, k, k), 1, cfg, ["event_id"])
        assert (got.count(), got.where("matches").count()) == counted[k]


def test_comparators_and_costs(spark):
    assert metrics.comparator_count(8) == 24 and metrics.comparator_count(1) == 0
    rows = spark.createDataFrame([(n,) for n in (1, 2, 8, 9, 1000)], "n int")
    assert [r[0] for r in rows.select(metrics.comparators(F.col("n"))).collect()] == [metrics.comparator_count(n) for n in (1, 2, 8, 9, 1000)]
    cfg = EngineConfig(seed=1)
    assert metrics.variance(cfg, 128, "tree") < metrics.variance(cfg.but(height=1), 128, "leaf") < metrics.variance(cfg, 128, "scan")


def test_sql_surface(spark):
    sqlapi.register_functions(spark)
    assert spark.sql("SELECT count(*) FROM tree_nodes(8, 2)").first()[0] == 15
    assert [tuple(r) for r in spark.sql("SELECT * FROM cover(7, 2) ORDER BY lo").collect()] == [(1, 4), (5, 6), (7, 7)]
    assert spark.sql("SELECT count(*) FROM range_bins(40)").first()[0] == 820
    view = spark.createDataFrame([(1, b, 10) for b in range(4)], "c long, bin int, est long")
    sqlapi.register(spark, EngineConfig(seed=1), view, view, view)
    assert sqlapi.ask(spark, 1, 2, 1).first().answer == 20


def test_python_source_and_readers(spark, tmp_path):
    cfg = EngineConfig(seed=1, bins=BinSpec.equal_width(0, 40, 4))
    rows = spark.createDataFrame([(i, float(i)) for i in range(40)], "event_id long, value double")
    engine = GrowingEngine(spark, cfg, str(tmp_path / "s"), "value", "event_id", volume=30)
    assert not engine.ingest(rows.where("event_id < 20")) and engine.ingest(rows.where("event_id >= 20"))
    sealed.register(spark)
    assert spark.read.format("sealed_store").load(f"file://{tmp_path}/s").count() == 40 and spark.read.format("sealed_store").load(str(tmp_path / "none")).count() == 0
    got = spark.read.format("sealed_store").load(str(tmp_path / "s"))
    assert got.count() == 40 and got.where("bin = 1").count() == 10 and got.where(F.col("bin").isin(0, 3)).count() == 20
    for fmt in ("csv", "json", "parquet", "orc"):
        (rows.write.csv(str(tmp_path / fmt), header=True) if fmt == "csv" else rows.write.format(fmt).save(str(tmp_path / fmt)))
        assert tables.read_upload(spark, str(tmp_path / fmt), fmt, "event_id long, value double").count() == 40
    assert tables.lengthened(rows, 3, "event_id", 100).select("event_id").distinct().count() == 120


def test_streams(spark, tmp_path):
    rows = [(i, f"2024-01-0{1 + i // 4} 0{i % 4}:00:00", i % 2) for i in range(12)]
    df = spark.createDataFrame(rows, "id long, t string, owner long").select("id", F.col("t").cast("timestamp").alias("ts"), "owner")
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    df.where("id < 3").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))  # sent twice
    stream = lambda: tables.stream_upload(spark, str(tmp_path / "in"), "id long, ts timestamp, owner long")

    def run(out, name, mode):
        spark.streams.resetTerminated()
        out.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)

    assert run(ingest.once(stream(), "id", "ts", "30 days"), "once", "append").count() == 12
    assert {r.n for r in run(ingest.tumbling(stream(), "ts"), "days", "complete").collect()} == {7, 4}
    assert ingest.sliding(df, "ts").count() == 4 and ingest.bursts(df, "ts", "owner").count() == 6
    padded = run(ingest.padded_uploads(stream(), "owner", "id", 4, timer=False), "padded", "append").collect()
    assert len(padded) % 4 == 0 and sum(r.is_real for r in padded) >= 8


def test_silent_owners_upload_too(spark, tmp_path):
    """Owner 2 has rows in the first trigger only; in the second it uploads its surplus and dummies all the same."""
    folder = str(tmp_path / "in")
    schema = "id long, owner long"
    for rows in ([(i, 1) for i in range(3)] + [(10 + i, 2) for i in range(5)], [(20, 1)]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
        time.sleep(1.1)  # files are taken in order of their time
    out = ingest.padded_uploads(tables.stream_upload(spark, folder, schema), "owner", "id", 4).withColumn("at", F.current_timestamp())
    running = out.writeStream.format("memory").queryName("silent").outputMode("append").trigger(processingTime="1 second").start()
    try:
        for _ in range(60):
            time.sleep(1)
            by = {}
            for r in spark.table("silent").collect():
                by.setdefault((r.owner, r.at), []).append(r.is_real)
            sizes = {o: [sum(v) for (x, _), v in sorted(by.items()) if x == o] for o in (1, 2)}
            if min(map(len, sizes.values())) >= 3:
                break
    finally:
        running.stop()
    assert all(len(v) == 4 for v in by.values()) and sizes[1][:2] == [3, 1] and sizes[2][:2] == [4, 1] and not any(sizes[1][2:] + sizes[2][2:])


def test_vectorised_functions(spark):
    df = spark.createDataFrame([(0, 3), (2, 3), (2, 3)], "b long, m long")
    assert df.select(udfs.dense_histogram("b", "m")).first()[0] == [1, 0, 2]
    assert df.select(udfs.l1_distance("b", "m")).first()[0] == 5
    assert abs(spark.range(1).select(udfs.noise_bound_udf(F.lit(0.001), F.lit(8.0))).first()[0] - 55.262) < 1e-3
