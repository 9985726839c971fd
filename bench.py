"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tidemark import catalogue as C
from tidemark.functions import intervals as I
from tidemark.functions.lineage import stored
from tidemark.operators import baselines as B
from tidemark.operators import metrics, query
from tidemark.operators import synopsis as S
from tidemark.plans import planner
from tidemark.plans.engine import GrowingEngine
from tidemark.sources.tables import load

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
HEADLINES = [
    "synopsis_boosted_E", "synopsis_boosted_L", "patch_store_E", "rebuild_store_E", "range_counts_E", "range_counts_L", "point_fetch_E", "range_fetch_E", "scan_range_E", "count_error_tail_E",
    "count_error_leaf_E", "count_error_scan_E", "record_error_tail_E", "secure_rows_tail_E", "secure_rows_full_E", "secure_rows_leaf_E", "epsilon_sweep_E", "store_rows_E", "fetch_rows_E", "lengthened_E",
]


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g").config("spark.ui.showConsoleProgress", "false").config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="bench-")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(f) -> tuple[float, object]:
    t = time.time()
    out = f()
    return round(time.time() - t, 4), out


def query_times(spark: SparkSession) -> dict:
    """Mean seconds a query at several updates: prepared synopses, and a scan of all rows each time."""
    rows = C.event_rows(spark, SF_DIR).select("update_no", "bin", "event_id").cache()
    leaf, k = S.leaf_once(rows, C.EVENTS)
    made = S.from_leaf(leaf, C.EVENTS, k)
    view = query.prepared(spark, made, C.EVENTS, k).cache()
    view.count()
    out = {}
    every = [(q, a, b) for q, (a, b) in enumerate(query.range_list(40))]
    for c in (x for x in (1, 10, 20, 50, 100, 200) if x <= k):
        now = view.where(F.col("c") == c).cache()
        now.count()
        # All 800 ranges as one batch, and one query alone.
        batch, _ = timed(lambda: query.count_query(now, query.range_queries(spark, 40)).collect())
        alone, _ = timed(lambda: now.where(F.col("bin").between(3, 20)).agg(F.sum("est")).first())
        scan, _ = timed(lambda: [B.scan_query(rows, every[i], c, C.EVENTS, "range").first() for i in range(3)])
        out[str(c)] = {"tree_batch_mean": round(batch / 800, 6), "tree_alone": alone, "scan": round(scan / 3, 4)}
    return out


def fetch_times(spark: SparkSession) -> dict:
    """Seconds to get the records of point and range queries at several updates: from written stores through the index, and by the scan, which ranks all rows."""
    leaf, k = C.event_leaf(spark, SF_DIR)
    segments, _, _, _ = C.planned(leaf, k, C.EVENTS)
    segments = segments.cache()
    rows = C.event_rows(spark, SF_DIR).select("update_no", "bin", "event_id", "value").cache()
    out = {}
    for c in (x for x in (1, 20, 100, 200) if x <= k):
        store = stored(C.laid_out(rows.where(F.col("update_no") <= c), segments, c).repartition("index_bin").sortWithinPartitions("index_bin", "pos"), "bench-store")
        got = lambda lo, hi, store=store: store.where(F.col("index_bin").between(lo, hi)).write.format("noop").mode("overwrite").save()
        got(0, 39)
        point, wide = timed(lambda: [got(b, b) for b in (3, 9, 20)])[0] / 3, timed(lambda: [got(a, b) for a, b in ((3, 9), (0, 20))])[0] / 2
        scan = timed(lambda: B.scan_fetch(rows, (3, 3, 3), c, C.EVENTS, ["event_id"]).write.format("noop").mode("overwrite").save())[0]
        out[str(c)] = {"point": round(point, 4), "range": round(wide, 4), "scan": scan}
    return out


def engine_at(spark: SparkSession, cfg, c: int, folder: str) -> GrowingEngine:
    """An engine as it stands after c - 1 updates of the events, without their rows: the state comes from the planner."""
    leaf, k = C.event_leaf(spark, SF_DIR)
    nodes = S.noisy_histograms(S.node_histograms(leaf, cfg, k), cfg).toPandas()
    new = {int(u): g.sort_values("bin")["cnt"].tolist() for u, g in leaf.toPandas().groupby("update_no")}
    est = {int(u): g.sort_values("bin")["est"].tolist() for u, g in S.from_leaf(leaf, cfg, k).toPandas().groupby("hi")}
    engine = GrowingEngine(spark, cfg, folder, "value", "event_id")
    engine.noisy = {(int(lo), int(hi)): g.sort_values("bin")["noisy"].tolist() for (lo, hi), g in nodes[nodes.hi < c].groupby(["lo", "hi"])}
    for u in range(1, c):
        planner.step(engine.state, cfg, u, new[u], est[u])
        engine.leaf.append(new[u])
    engine.update_no = c - 1
    return engine


def update_seconds(spark: SparkSession) -> dict:
    """Seconds of one whole update by the engine (block written and ranked, synopsis, runs, commit) at updates 64 and 128; and of all updates in bulk, laid out and written."""
    out, folder = {}, tempfile.mkdtemp(prefix="bench-engine-")
    rows = load(spark, SF_DIR, "events")
    for name, cfg in (("leaf", C.LEAF), ("full", C.FULL), ("tail", C.EVENTS)):
        for c in (64, 128):
            engine = engine_at(spark, cfg, c, f"{folder}/{name}-{c}")
            block = rows.where(F.col("event_id").between((c - 1) * 500, c * 500 - 1))
            out[f"{name}_at_{c}"] = timed(lambda: engine.ingest(block))[0]  # noqa: B023
    cfg = C.LINES.but(max_updates=200, rows_per_update=3000)

    def bulk():
        lines = C.line_rows(spark, SF_DIR, cfg)
        leaf, k = S.leaf_once(lines, cfg)
        segments = C.planned(leaf, k, cfg)[0]
        live = stored(planner.live(spark, segments.drop("epoch"), I.cover_nodes(k, 2, cfg.levels)), "bench-runs")
        stored(planner.lay_out(C.blocks_ranked(lines, C.LINE_ORDER), live), "bench-bulk")
        return lines, k

    out["bulk_lineitem"], (lines, k) = timed(bulk)
    engine = GrowingEngine(spark, cfg, f"{folder}/lines", "l_extendedprice", "l_orderkey")
    three = [lines.where(F.col("update_no") == u).select(*C.LINE_ORDER) for u in range(1, 4)]
    out["incremental_lineitem_each"] = round(timed(lambda: [engine.ingest(b) for b in three])[0] / 3, 3)
    return out


def secure_ratio(spark: SparkSession) -> dict:
    """Work of a range query by the scan against prepared stores, weighted by the secure back-end's cost of a step."""
    rows = C.queries()["query_cost_E"](spark, SF_DIR).where("c in (1, 10, 20, 50, 100, 200)").collect()
    return {str(r.c): round(r.ratio) for r in sorted(rows)}


def update_costs(spark: SparkSession) -> dict:
    """Rows into secure computation, comparators, and planning seconds of each strategy over all updates."""
    leaf, k = C.event_leaf(spark, SF_DIR)
    rows = leaf.toPandas()
    out = {}
    for name, cfg in (("leaf", C.LEAF), ("full", C.EVENTS.but(strategy="full")), ("tail", C.EVENTS)):
        made = S.boosted(S.noisy_histograms(S.node_histograms(leaf, cfg, k), cfg), cfg, k).toPandas()
        new = {int(c): g.sort_values("bin")["cnt"].tolist() for c, g in rows.groupby("update_no")}
        est = {int(c): g.sort_values("bin")["est"].tolist() for c, g in made.groupby("hi")}
        seconds, (_, costs) = timed(lambda: planner.simulate(cfg, new, est))
        secure = {c[0]: c[3] for c in costs}
        work = {c: 2 * metrics.comparator_count(n + 40) + n + 40 for c, n in secure.items()}
        out[name] = {"plan_seconds": seconds, "mean_rows": round(sum(secure.values()) / k), "at_64": [secure.get(64), work.get(64)], "at_128": [secure.get(128), work.get(128)], "total_comparators": sum(work.values())}
    out["speedup_128_tail_vs_full"] = round(out["full"]["at_128"][1] / out["tail"]["at_128"][1], 2) if k >= 128 else None
    return out


def errors(spark: SparkSession) -> dict:
    """Mean errors over all updates, points and ranges, of each strategy; and the sweep of epsilon."""
    out = {}
    mean = lambda df: round(df.agg(F.sum("abs_error") / F.sum("queries")).first()[0], 2)
    for ranges in (False, True):
        kind = "range" if ranges else "point"
        out[f"count_{kind}"] = {
            "scan": mean(metrics.count_error(C._scan(spark, SF_DIR, kind))), "leaf": mean(metrics.count_error(C._answers(spark, SF_DIR, ranges, C.LEAF))), "tree": mean(metrics.count_error(C._answers(spark, SF_DIR, ranges))),
        }
        exact = C._exact(spark, SF_DIR, ranges)
        out[f"record_{kind}"] = {n: mean(metrics.record_error(C._fetched(spark, SF_DIR, ranges, cfg), exact)) for n, cfg in (("leaf", C.LEAF), ("full", C.FULL), ("tail", C.EVENTS))}
    sweep = C.queries()["epsilon_sweep_measures_E"](spark, SF_DIR).orderBy("epsilon").collect()
    k = C.event_leaf(spark, SF_DIR)[1]
    out["epsilon"] = {str(r.epsilon): {"count_error": round(r.count_error / k / 40, 2), "record_error": round(r.record_error / k / 40, 2), "secure_rows": round(r.secure_rows / k), "work": round(r.work / k)} for r in sweep}
    return out


def long_run(spark: SparkSession) -> dict:
    """600 updates: where the leaf's count error passes the tree's."""
    leaf, k = S.leaf_once(C.line_rows(spark, SF_DIR), C.LINES)
    q, per = query.point_queries(spark, 40), {}
    for name, cfg in (("leaf", C.LINES.but(height=1)), ("tree", C.LINES)):
        per[name] = metrics.count_error(query.count_query(query.prepared(spark, S.from_leaf(leaf, cfg, k), cfg, k), q)).select("c", (F.col("abs_error") / F.col("queries")).alias(name))
    both = per["leaf"].join(per["tree"], "c").cache()
    at = {r.c: (round(r.leaf, 2), round(r.tree, 2)) for r in both.where("c in (50, 100, 200, 300, 400, 500, 600)").collect()}
    return {"updates": k, "leaf_tree_error_at": at, "leaf_first_above_at": metrics.crossing(both, "leaf", "tree")}


def main() -> None:
    spark = session()
    found = C.queries()
    timed(lambda: C.flagship(spark, SF_DIR).collect())  # warms up
    times = {n: timed(lambda n=n: found[n](spark, SF_DIR).write.format("noop").mode("overwrite").save())[0] for n in HEADLINES}
    more = {}
    if "--all" in sys.argv or os.environ.get("BENCH_ALL", "1") == "1":
        more = {
            "query_seconds": query_times(spark), "fetch_seconds": fetch_times(spark), "scan_to_prepared_work": secure_ratio(spark), "update": update_costs(spark), "update_seconds": update_seconds(spark), "errors": errors(spark),
            "long_run": long_run(spark),
        }
    print(json.dumps({"metric": "headline_total", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1]} | more))


if __name__ == "__main__":
    main()
