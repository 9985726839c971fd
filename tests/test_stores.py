"""Layout, planner and engine against a row-by-row simulation in plain Python."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions import intervals as I
from tidemark.operators import baselines, layout, query
from tidemark.operators import synopsis as S
from tidemark.plans import planner
from tidemark.plans.engine import GrowingEngine

ROWS = "bin int, is_real boolean, item long"


def _brute_fit(rows, targets, spill):
    """rows: (bin, is_real, item) in Python lists: the marks-and-sort form of the primitive."""
    placed, waiting = [], []
    for b in range(len(targets)):
        own = sorted((r for r in rows if r[0] == b), key=lambda r: (not r[1], r[2]))
        placed += own[: targets[b]]
        waiting += own[targets[b] :]
    waiting.sort(key=lambda r: (not r[1], r[0], r[2]))
    n = min(sum(targets), len(rows)) if spill else len(placed)
    whole = placed + waiting
    return whole[:n], whole[n:]


def _case(*kinds):
    rows, item = [], 0
    for b, (real, dummy) in enumerate(kinds):
        for k in range(real + dummy):
            rows.append((b, k < real, item))
            item += 1
    return rows


@pytest.mark.parametrize("kinds,spill", [(((3, 1), (1, 3), (1, 1)), True), (((3, 1), (1, 1), (1, 1)), True), (((3, 1), (1, 1), (1, 1)), False), (((0, 0), (0, 0), (0, 0)), True)])
def test_three_bins(spark, kinds, spill):
    rows, targets = _case(*kinds), [2, 3, 1]
    t = spark.createDataFrame(list(enumerate(targets)), "bin int, target long")
    got = layout.fit_to_bins(spark.createDataFrame(rows, ROWS), t, ["item"], spill).collect()
    out, waiting = _brute_fit(rows, targets, spill)
    assert [(r.bin, r.is_real, r.item) for r in sorted((r for r in got if r.placed), key=lambda r: r.pos)] == out
    assert [(r.bin, r.is_real, r.item) for r in sorted((r for r in got if not r.placed), key=lambda r: r.pos)] == waiting
    runs, rest = planner.fit([(b, "r" if real else "d", i, 1) for b, real, i in rows], targets, spill)
    assert [(r[0], r[1] == "r", r[2]) for part in runs for r in part] == out
    assert [(r[0], r[1] == "r", r[2]) for r in rest] == waiting


def test_clamp_split_truncate(spark):
    t = spark.createDataFrame([(0, 5), (1, 4), (2, 3)], "bin int, target long")
    assert [r.target for r in layout.clamp_to_capacity(t, 10).orderBy("bin").collect()] == [5, 4, 1]
    index = spark.createDataFrame([(1, 1, 0, 10, 0, 10), (1, 1, 1, 2, 10, 12), (1, 1, 2, 7, 12, 19)], "lo int, hi int, bin int, n long, start_pos long, end_pos long")
    store = spark.range(19).select(F.lit(1).alias("lo"), F.lit(1).alias("hi"), F.col("id").alias("pos"))
    heads, tails = layout.split_tails(store, index, 3)
    n = lambda df: {r.index_bin: r["count"] for r in df.groupBy("index_bin").count().collect()}
    assert n(heads) == {0: 7, 2: 4} and n(tails) == {0: 3, 1: 2, 2: 3}
    whole = layout.stitch_bins(heads, tails.select("index_bin", "pos")).orderBy("pos").collect()
    assert [r.index_bin for r in whole] == [0] * 10 + [1] * 2 + [2] * 7
    cfg = EngineConfig(seed=1, bins=BinSpec.identity(0, 2), p=0.5, height=1)
    deferred = spark.range(10).select(F.col("id").alias("pos"), (F.col("id") < 6).alias("is_real"))
    assert layout.truncate_deferred(deferred, cfg, 2, 10, 6).count() == 4 and layout.truncate_deferred(deferred, cfg.but(cut_rule="guard"), 2, 10, 6).count() == 6


def test_oblivious_sort(spark):
    for n in (0, 1, 2, 7, 16):
        values = np.random.default_rng(n).permutation(n).astype(float)
        got = layout.oblivious_sort(spark.createDataFrame([(float(v),) for v in values], "v double"), "v").orderBy("place").collect()
        assert [r.v for r in got] == sorted(values.tolist())
    rng = np.random.default_rng(4)
    values = [None if i % 11 == 0 else int(x) for i, x in enumerate(rng.integers(-50, 50, 150))]
    for kind, of in (("long", lambda v: v), ("string", lambda v: f"s{v}")):  # many blocks, ties and nulls
        own = [None if v is None else of(v) for v in values]
        got = layout.oblivious_sort(spark.createDataFrame([(v,) for v in own], f"v {kind}").repartition(3), "v", block=16).orderBy("place").collect()
        assert [r.place for r in got] == list(range(150)) and [r.v for r in got] == sorted((v for v in own if v is not None)) + [None] * own.count(None)
    with pytest.raises(ValueError):
        layout.oblivious_sort(spark.range(3), "id", block=12)


def _brute_protocol(cfg, new, estimates):
    """Every update on lists of rows; returns for each store its bins' row lists, and the deferred rows."""
    stores, deferred, arrived, serial, out = {}, [], [0] * cfg.m, [0] * cfg.m, {}
    for c in sorted(new):
        before = [stores.pop(n) for n in sorted(I.absorbed_roots(c, cfg.branching, cfg.levels))]
        heads, pool = [[] for _ in range(cfg.m)], []
        for store in before:
            for k, rows in enumerate(store):
                cut = max(0, len(rows) - cfg.d) if cfg.strategy == "tail" else 0
                heads[k] += rows[:cut]
                pool += rows[cut:]
        pool += deferred
        for k, n in enumerate(new[c]):
            pool += [(k, True, arrived[k] + i) for i in range(n)]
            arrived[k] += n
        for k in range(cfg.m):
            pool += [(k, False, serial[k] + i) for i in range(cfg.d)]
            serial[k] += cfg.d
        wanted, left, targets = [max(0, max(0, e) - len(h)) for e, h in zip(estimates[c], heads)], len(pool), []
        for w in wanted:
            targets.append(min(w, left))
            left -= targets[-1]
        fitted, waiting = _brute_fit(pool, targets, cfg.spill)
        cut = cfg.m * cfg.d * len(before)
        deferred = waiting[: max(0, len(waiting) - cut)]
        parts = []
        if cfg.spill:
            at = 0
            for t in targets:
                parts.append(fitted[at : at + t])
                at += t
        else:
            parts = [[r for r in fitted if r[0] == k] for k in range(cfg.m)]
        stores[I.root_of(c, cfg.branching, cfg.levels)] = out[c] = [h + p for h, p in zip(heads, parts)]
    return out, deferred


@settings(deadline=None, max_examples=60)
@given(st.integers(0, 10_000), st.sampled_from(["tail", "full"]), st.booleans(), st.sampled_from([None, 1]), st.sampled_from([0.001, 0.3, 0.9]), st.sampled_from([2, 3]))
def test_planner_is_the_protocol(seed, strategy, spill, height, p, b):
    cfg = EngineConfig(seed=1, epsilon=4.0, max_updates=16, bins=BinSpec.identity(0, 3), strategy=strategy, spill=spill, height=height, p=p, branching=b)
    rng = np.random.default_rng(seed)
    new = {c: rng.integers(0, 12, 4).tolist() for c in range(1, 10)}
    total = np.cumsum([new[c] for c in new], axis=0)
    estimates = {}
    for c in new:
        lo = I.root_of(c, b, cfg.levels)[0]
        true = total[c - 1] - (total[lo - 2] if lo > 1 else 0)
        estimates[c] = (true + np.round(rng.laplace(0, 3, 4))).astype(int).tolist()
    want, deferred = _brute_protocol(cfg, new, estimates)
    segments, costs = planner.simulate(cfg, new, estimates)
    got = {}
    for c, _, _, k, pos, own, real, first, n in sorted(segments, key=lambda s: (s[0], s[4])):
        got.setdefault(c, [[] for _ in range(4)])[k] += [(own, real, first + i) for i in range(n)]
    assert {c: got.get(c, [[] for _ in range(4)]) for c in want} == want
    assert (costs[-1][5], costs[-1][6]) == (sum(r[1] for r in deferred), sum(not r[1] for r in deferred))
    # Records are conserved: in live stores, deferred, or cut.
    live = [r for a, z in I.cover_nodes(9, b, cfg.levels) for part in want[z] for r in part if r[1]]
    assert len(live) + costs[-1][5] + sum(c[7] for c in costs) == int(total[-1].sum())
    if spill and strategy == "full":
        assert all(sum(len(x) for x in want[c]) == min(sum(max(0, e) for e in estimates[c]), dict((k[0], k[3]) for k in costs)[c]) for c in want)


def test_height_one_makes_strategies_equal():
    rng = np.random.default_rng(5)
    new = {c: rng.integers(0, 9, 3).tolist() for c in range(1, 8)}
    est = {c: (np.array(new[c]) + rng.integers(-3, 4, 3)).tolist() for c in new}
    cfg = EngineConfig(seed=1, height=1, bins=BinSpec.identity(0, 2))
    assert planner.simulate(cfg, new, est) == planner.simulate(cfg.but(strategy="full"), new, est)


def test_leakage_depends_on_the_synopsis_only():
    """Two inputs with the same released estimates leave artefacts of the same sizes."""
    cfg = EngineConfig(seed=1, bins=BinSpec.identity(0, 2), max_updates=8)
    est = {c: [8, 9, 10] for c in range(1, 7)}
    sizes = []
    for new in ([5, 6, 7], [6, 6, 6]):
        segments, costs = planner.simulate(cfg, {c: new for c in est}, est)
        by = {}
        for s in segments:
            by[s[0], s[3]] = by.get((s[0], s[3]), 0) + s[8]
        sizes.append((by, [(c[0], c[3], c[5] + c[6]) for c in costs]))
    assert sizes[0] == sizes[1]


def test_deferral_is_a_queue(spark):
    one = spark.createDataFrame([(i + 1, n, 0) for i, n in enumerate([2, 0, 0, 4])], "update_no long, new long, z long").withColumn("target", F.element_at(F.array(F.lit(0), F.lit(1), F.lit(3), F.lit(0)), F.col("update_no").cast("int")).cast("long"))
    got = baselines.deferral(one, [], "new", "target").orderBy("update_no").collect()
    assert [r.deferred for r in got] == [2, 1, 0, 4]


def test_incremental_equals_bulk_equals_stream(spark, tmp_path):
    cfg = EngineConfig(seed=1, bins=BinSpec.equal_width(0, 40, 4), max_updates=8, rows_per_update=30, p=0.3)
    rng = np.random.default_rng(11)
    rows = spark.createDataFrame([(int(i), float(v)) for i, v in enumerate(rng.uniform(0, 45, 150))], "event_id long, value double")
    rows = rows.withColumn("update_no", F.floor(F.col("event_id") / 30).cast("long") + 1)
    coded = rows.withColumn("bin", cfg.bins.encode(F.col("value")))
    leaf = S.leaf_histograms(coded, cfg, 5)
    segments, _ = planner.plan(leaf, S.synopses(coded, cfg, 5), cfg)
    live = planner.live(spark, segments.drop("epoch"), I.cover_nodes(5))
    key = ["lo", "hi", "index_bin", "pos0", "own_bin", "is_real", "first", "n"]
    bulk = sorted(tuple(r) for r in live.select(*key).collect())
    engine = GrowingEngine(spark, cfg, str(tmp_path / "store"), "value", "event_id")
    for c in range(1, 6):
        assert engine.ingest(rows.where(F.col("update_no") == c).select("event_id", "value"), c)
        assert not engine.ingest(rows.limit(1).select("event_id", "value"), c)  # a batch that comes again
        engine = GrowingEngine(spark, cfg, str(tmp_path / "store"), "value", "event_id")  # restart from the last commit
    assert sorted(tuple(r) for r in engine.segments().select(*key).collect()) == bulk
    got = engine.stores()
    assert got.count() == sum(s[7] for s in bulk if s[5]) and got.select("event_id").distinct().count() == got.count()
    assert got.groupBy("lo", "hi", "pos").count().where("count > 1").count() == 0

    from tidemark.sources.tables import stream_upload
    from tidemark.streaming.ingest import run_stream

    for c in range(1, 6):
        rows.where(F.col("update_no") == c).select("event_id", "value").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    streamed = GrowingEngine(spark, cfg, str(tmp_path / "streamed"), "value", "event_id")
    run_stream(stream_upload(spark, str(tmp_path / "in"), "event_id long, value double"), streamed, str(tmp_path / "cp"))
    assert sorted(tuple(r) for r in streamed.segments().select(*key).collect()) == bulk


def test_an_engine_over_epochs_and_restarts_equals_bulk(spark, tmp_path):
    """Five updates in epochs of two; a restart before each, with a secret key."""
    cfg = EngineConfig(bins=BinSpec.equal_width(0, 40, 4), max_updates=2, rows_per_update=30, p=0.3)
    rng = np.random.default_rng(3)
    rows = spark.createDataFrame([(int(i), float(v)) for i, v in enumerate(rng.uniform(0, 45, 150))], "event_id long, value double").withColumn("update_no", F.floor(F.col("event_id") / 30).cast("long") + 1)
    folder = str(tmp_path / "store")
    for c in range(1, 6):
        engine = GrowingEngine(spark, cfg.but(seed=None), folder, "value", "event_id")
        released = dict(engine.noisy)
        engine.ingest(rows.where(F.col("update_no") == c).select("event_id", "value"))
        assert c in (3, 5) or all(engine.noisy[n] == v for n, v in released.items())  # nothing is drawn again
        again = GrowingEngine(spark, cfg.but(seed=None), folder, "value", "event_id")
        assert (again.noisy, again.estimates, again.cfg.seed, again.ledger.rows, again.past) == (engine.noisy, engine.estimates, engine.cfg.seed, engine.ledger.rows, engine.past)
    coded = rows.withColumn("bin", engine.cfg.bins.encode(F.col("value")))
    leaf, k = S.leaf_once(coded, engine.cfg)
    made = S.epoch_synopses(leaf, engine.cfg, k)
    segments, costs = planner.plan(leaf, made, engine.cfg)
    key = ["epoch", "lo", "hi", "index_bin", "pos0", "own_bin", "is_real", "first", "n"]
    live = {(e, *n) for e in range(3) for n in I.cover_nodes(min(2, k - 2 * e), 2, engine.cfg.levels)}
    assert sorted(tuple(r) for r in engine.segments().select(*key).collect()) == sorted(tuple(r) for r in segments.select(*key).collect() if r[:3] in live)
    est = {}
    for r in made.collect():
        est[r.bin] = est.get(r.bin, 0) + (r.est if ((r.hi - 1) // 2, (r.lo - 1) % 2 + 1, (r.hi - 1) % 2 + 1) in live else 0)
    assert {r.bin: r.est for r in engine.view().collect()} == est
    costs = costs.toPandas()
    got = engine.stores()
    assert got.select("event_id").distinct().count() == got.count() == rows.where("value is not null").count() - costs.sort_values(["epoch", "update_no"]).deferred_real.iloc[-1] - costs.cut_real.sum()
    spent = engine.ledger.frame(spark).where("artifact = 'synopsis'").groupBy(F.floor((F.col("update_no") - 1) / 2)).agg(F.max("epsilon")).collect()
    assert all(r[1] <= cfg.epsilon + 1e-9 for r in spent)
    with pytest.raises(ValueError, match="public parameters"):
        GrowingEngine(spark, cfg.but(epsilon=2.0), folder, "value", "event_id")


@pytest.mark.parametrize("uploads", [1, 20])
def test_a_large_upload_is_stored_whole(spark, tmp_path, uploads):
    """100,000 rows with payload: stored rows are what the runs say, each at a place of its own."""
    cfg = EngineConfig(seed=1, bins=BinSpec.equal_width(0, 500, 40), max_updates=32)
    rows = spark.read.parquet("/root/testdata/sf0.1/events.parquet")
    n = rows.count()
    engine = GrowingEngine(spark, cfg, str(tmp_path / "s"), "value", "event_id")
    for u in range(uploads):
        engine.ingest(rows.where((F.col("event_id") >= u * n // uploads) & (F.col("event_id") < (u + 1) * n // uploads)))
    got = engine.stores()
    want = sum(r[3] for _, _, store in engine._live() for runs in store for r in runs if r[1] == "r")
    assert got.count() == want == got.select("lo", "hi", "pos").distinct().count() == got.select("event_id").distinct().count()
    assert want + sum(r[3] for r in engine.state.deferred if r[1] == "r") <= n


def test_ranks_are_a_permutation_whatever_the_payload(spark):
    df = spark.range(500_000).select((F.xxhash64("id") % 40).cast("int").alias("bin"), F.xxhash64("id", F.lit(1)).alias("o"), F.repeat(F.lit("x"), 30).alias("payload"), "id")
    from tidemark.operators.ranks import sharded_rank

    out = sharded_rank(df, ["o", "id"], [], chunks=13)
    assert out.agg(F.min("rank"), F.max("rank"), F.count_distinct("rank")).first()[:] == (0, 499_999, 500_000)
    by = sharded_rank(df, ["o", "id"], ["bin"]).groupBy("bin").agg(F.count("*").alias("n"), F.max("rank").alias("top"), F.count_distinct("rank").alias("d"))
    assert by.where("top <> n - 1 or d <> n").count() == 0 and by.count() == 79
    # Only some columns read, and both orders agree with a plain window.
    assert out.select("id", "rank").orderBy("rank").limit(5).select("id").collect() == df.orderBy("o", "id").limit(5).select("id").collect()


@pytest.mark.parametrize("spill", [True, False])
def test_fit_to_bins_with_payload_at_size(spark, spill):
    """300,000 rows in 10 bins with too little room: as many rows placed as targets say, each at its own place; two pools at once."""
    df = spark.range(600_000).select((F.col("id") % 2).alias("pool"), (F.floor(F.col("id") / 2) % 10).cast("int").alias("bin"), F.lit(True).alias("is_real"), F.col("id").alias("item"), F.repeat(F.lit("y"), 20).alias("payload"))
    targets = spark.range(20).select((F.col("id") % 2).alias("pool"), F.floor(F.col("id") / 2).cast("int").alias("bin"), F.lit(25_000).cast("long").alias("target"))
    out = layout.fit_to_bins(df, targets, ["item"], spill, keys=["pool"])
    placed = out.where("placed").groupBy("pool").agg(F.count("*").alias("n"), F.count_distinct("pos").alias("d"), F.max("pos").alias("top")).collect()
    assert len(placed) == 2 and all((r.n, r.d, r.top) == (250_000, 250_000, 249_999) for r in placed)
    assert out.count() == 600_000 and out.where("placed").groupBy("pool", "index_bin").count().where("count <> 25000").count() == 0
    assert out.where("placed and payload is null").count() == 0


def test_shared_store_opens_to_what_it_holds(spark):
    rows = spark.createDataFrame([(1, 1, p, p % 3 != 0, p // 2, (1 << 40) + p if p % 3 else None) for p in range(8)], "lo int, hi int, pos long, is_real boolean, bin int, item long")
    index = spark.createDataFrame([(1, 1, b, 2 * b, 2 * b + 2) for b in range(4)], "lo int, hi int, bin int, start_pos long, end_pos long")
    for seed in (1, None):
        store = query.SharedStore(rows, index, ["item"], seed)
        sent = store.fetch(spark.createDataFrame([(7, 0), (7, 3), (8, 1)], "query_id long, bin int"))
        opened = sorted(map(tuple, store.open(sent, strip=False).select("query_id", "pos", "is_real", "item").collect()))
        assert opened == [(q, p, p % 3 != 0, (1 << 40) + p if p % 3 else 0) for q, p in ((7, 0), (7, 1), (7, 6), (7, 7), (8, 2), (8, 3))]
        assert all(r.is_real for r in store.open(sent).collect()) and store.open(sent).count() == 3
        for server in sent:  # one side alone tells neither items nor dummies
            assert not {r.item for r in server.collect()} & {(1 << 40) + p for p in range(8)} and len({r.is_real for r in server.collect()}) > 2


def test_roles(spark):
    stores = spark.createDataFrame([(0, True), (0, False), (1, True)], "index_bin int, is_real boolean")
    bins = spark.createDataFrame([(7, 0)], "query_id long, bin int")
    view = spark.createDataFrame([(1, 0, 2, 1)], "c long, bin int, est long, true_cnt long")
    assert query.Analyst("trusted", stores, view).fetch(bins).count() == 2
    assert query.Analyst("trusted", stores, view).fetch(bins, strip=True).count() == 1
    with pytest.raises(PermissionError):
        query.Analyst("untrusted", stores, view).fetch(bins)
    assert query.Analyst("untrusted", stores, view).count(bins).first().answer == 2


def test_more_updates_than_a_tree_is_planned_for(spark, sf):
    """Live stores, the deferred buffer and what was cut hold each row once, however many updates a run has."""
    from collections import Counter as Count

    from tidemark import catalogue as C

    cfg = C.EVENTS.but(max_updates=6, rows_per_update=50)
    segments, costs, made, k = C.event_plan(spark, sf, cfg)
    rows = C.event_rows(spark, sf, cfg).where("bin is not null")
    assert k > 2 * cfg.max_updates
    costs = costs.orderBy("update_no").toPandas()
    assert list(costs.update_no) == list(range(1, k + 1))
    stored = C.store_rows(spark, sf, cfg).toPandas()
    real = stored[stored.is_real]
    assert len(real) == real.item.nunique() == rows.count() - costs.deferred_real.iloc[-1] - costs.cut_real.sum()
    cover, est = I.cover_nodes(k, 2, cfg.levels), {(r.lo, r.hi, r.bin): r.est for r in made.collect()}
    assert set(zip(stored.lo, stored.hi)) == set(cover)
    if not costs.shortfall.sum() and not costs.negative_targets.sum():
        size = Count(zip(stored.lo, stored.hi, stored["index_bin"]))
        assert all(size[lo, hi, b] == max(0, est[lo, hi, b]) for lo, hi in cover for b in range(cfg.m))


def test_deferred_rows_go_on_in_the_next_epoch(spark, sf):
    from tidemark import catalogue as C

    cfg = C.EVENTS.but(max_updates=6, rows_per_update=50)
    rows = C.event_rows(spark, sf, cfg)
    leaf, k = S.leaf_once(rows, cfg)
    segments, costs = planner.plan(leaf, S.epoch_synopses(leaf, cfg, k), cfg)
    costs, runs = costs.orderBy("epoch", "update_no").toPandas(), segments.where("is_real").toPandas()
    n = 0
    for e in range(-(-k // 6)):
        own = runs[(runs.epoch == e) & np.array([x in I.cover_nodes(min(6, k - 6 * e), 2, cfg.levels) for x in zip(runs.lo, runs.hi)])]
        n += own.n.sum()
    assert n == rows.where("bin is not null").count() - costs.deferred_real.iloc[-1] - costs.cut_real.sum()
