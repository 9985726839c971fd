"""The growing store one upload at a time: buffer, trigger, synopsis, store, commit.

Rows are written once, at their update, clustered by bin and numbered by arrival inside it. Stores are manifests: runs of those numbers for each
bin. An update therefore writes its block and a few runs; heads, tails and absorbed stores are never copied. The state is one
JSON row in a new folder for each commit; a folder without Spark's success mark does not count, so a driver or executor
that dies leaves the state before.

The state holds the noise key, every noisy node that was released and the ledger: a restarted engine goes on with the key of the run, whatever seed its
configuration has, and draws noise only for nodes that close at the update itself, so that nothing is ever released twice. After max_updates updates an
epoch ends: its stores stay, a fresh tree with a noise key of its own begins, and the deferred buffer goes on. The state is of the order of
max_updates * m numbers for each epoch, however many rows there are.
"""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.config import EngineConfig
from tidemark.functions.intervals import path_nodes, root_of, subtree_nodes
from tidemark.functions.privacy import LeakLedger, node_epsilon, total_epsilon
from tidemark.operators import synopsis as S
from tidemark.operators.ranks import sharded_rank
from tidemark.plans import planner as P


class GrowingEngine:
    def __init__(self, spark: SparkSession, cfg: EngineConfig, folder: str, value: str, row_id: str, volume: int | None = None):
        """volume: rows that the buffer needs before an update; None: every upload is one."""
        self.spark, self.cfg, self.folder, self.value, self.row_id, self.volume = spark, cfg, folder.rstrip("/"), value, row_id, volume
        self.ledger = LeakLedger(total_epsilon(cfg))
        self._load()

    # State

    def _fs(self, path: str):
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _versions(self) -> list[int]:
        fs, p = self._fs(f"{self.folder}/state")
        if not fs.exists(p):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(p)]
        return sorted(int(n) for n in names if n.isdigit() and fs.exists(self._fs(f"{self.folder}/state/{n}/_SUCCESS")[1]))

    def _public(self) -> dict:
        """The public parameters of the run: all but the key."""
        return json.loads(json.dumps({k: v for k, v in asdict(self.cfg).items() if k != "seed"}))

    def _load(self) -> None:
        versions = self._versions()
        self.version = versions[-1] if versions else -1
        at = json.loads(self.spark.read.text(f"{self.folder}/state/{self.version}").first()[0]) if versions else {}
        if at and {"tree": None, **at["public"]} != self._public():
            raise ValueError("the store in this folder was made with other public parameters")
        self.cfg = self.cfg.but(seed=at["key"]) if at else self.cfg
        self.update_no, self.last_batch = at.get("update_no", 0), at.get("last_batch", -1)
        self.leaf, self.buffered = at.get("leaf", []), at.get("buffered", [])
        runs = lambda store: [[tuple(r) for r in part] for part in store]
        self.state = P.State({tuple(n): runs(store) for n, store in at.get("stores", [])}, [tuple(r) for r in at.get("deferred", [])], at.get("arrived", []), at.get("serials", []))
        self.noisy = {tuple(n): v for n, v in at.get("noisy", [])}
        self.past = {tuple(n): runs(store) for n, store in at.get("past", [])}
        self.estimates = {tuple(n): e for n, e in at.get("estimates", [])}
        self.ledger.rows = [tuple(r) for r in at.get("ledger", [])]

    def _commit(self) -> None:
        pairs = lambda d: [[list(n), v] for n, v in d.items()]
        made = {
            "key": str(self.cfg.seed), "public": self._public(), "update_no": self.update_no, "last_batch": self.last_batch, "leaf": self.leaf, "buffered": self.buffered, "stores": pairs(self.state.stores),
            "deferred": self.state.deferred, "arrived": self.state.arrived, "serials": self.state.serials, "noisy": pairs(self.noisy), "past": pairs(self.past), "estimates": pairs(self.estimates),
            "ledger": self.ledger.rows,
        }
        self.version += 1
        self.spark.createDataFrame([(json.dumps(made),)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.folder}/state/{self.version}")

    # Growing

    def ingest(self, upload: DataFrame, batch_id: int | None = None) -> bool:
        """Takes one upload; True if it fired an update. A batch that was taken before is ignored."""
        batch = self.last_batch + 1 if batch_id is None else batch_id
        if batch <= self.last_batch:
            return False
        rows = upload.withColumn("bin", self.cfg.bins.encode(F.col(self.value))).where("bin is not null")
        rows.write.mode("overwrite").parquet(f"{self.folder}/buffer/{batch}")
        self.buffered, self.last_batch = [*self.buffered, batch], batch
        block = self.spark.read.parquet(*[f"{self.folder}/buffer/{b}" for b in self.buffered])
        fired = self.volume is None or block.count() >= self.volume
        if fired:
            self._update(block)
        self._commit()
        return fired

    def _update(self, block: DataFrame) -> None:
        c = self.update_no + 1
        epoch, i = self.cfg.epoch_of(c)
        if i == 1 and epoch:
            # Stores of the epoch before stay as they are; its deferred rows go on.
            self.past |= {(epoch - 1, *n): store for n, store in self.state.stores.items()}
            self.state.stores, self.leaf, self.noisy = {}, [], {}
        counts = {r["bin"]: r["count"] for r in block.groupBy("bin").count().collect()}  # m numbers
        new = [counts.get(k, 0) for k in range(self.cfg.m)]
        arrived = self.state.arrived or [0] * self.cfg.m
        offset = F.element_at(F.array(*[F.lit(a).cast("long") for a in arrived]), F.col("bin") + 1)
        ranked = sharded_rank(block, [self.row_id], ["bin"], "rank").withColumn("rank", F.col("rank") + offset)
        ranked.sortWithinPartitions("bin", "rank").write.mode("overwrite").parquet(f"{self.folder}/rows/update_no={c}")
        self.leaf.append(new)
        estimates = self._release(epoch, i)
        node = root_of(i, self.cfg.branching, self.cfg.levels)
        out = P.step(self.state, self.cfg, i, new, estimates)
        self.estimates[epoch, *node] = estimates
        self.update_no, self.buffered = c, []
        closed = len(path_nodes(i, self.cfg.branching, self.cfg.levels))
        self.ledger.record(c, "synopsis", closed * self.cfg.m, closed * node_epsilon(self.cfg))
        self.ledger.record(c, "upload and tails sorted", out["secure_rows"])
        self.ledger.record(c, "deferred", out["deferred_real"] + out["deferred_dummy"])

    def _release(self, epoch: int, i: int) -> list[int]:
        """Noisy histograms of the nodes that close at update i of the epoch, kept for good, and the estimates of its root from them and its subtree's."""
        b, levels = self.cfg.branching, self.cfg.levels
        closing = path_nodes(i, b, levels)
        true = [(lo, hi, level, k, sum(self.leaf[u][k] for u in range(lo - 1, hi))) for level, (lo, hi) in enumerate(closing, 1) for k in range(self.cfg.m)]
        nodes = self.spark.createDataFrame(true, "lo long, hi long, level int, bin int, true_cnt long")
        made = {(r.lo, r.hi, r.bin): r.noisy for r in S.noisy_histograms(nodes, self.cfg.in_epoch(epoch)).select("lo", "hi", "bin", "noisy").collect()}  # levels * m numbers
        self.noisy |= {(lo, hi): [made[lo, hi, k] for k in range(self.cfg.m)] for lo, hi in closing}
        root = closing[-1]
        if not self.cfg.boost:
            return self.noisy[root]
        # An average over the subtree: each node weighs with its size, whole numbers until the division.
        weigh = [((hi - lo + 1) * (b - 1), self.noisy[lo, hi]) for lo, hi in subtree_nodes(i, b, levels)]
        den = (root[1] - root[0] + 1) * b - 1
        return [(2 * sum(w * n[k] for w, n in weigh) + den) // (2 * den) for k in range(self.cfg.m)]

    # Reading

    def _live(self) -> list[tuple[int, tuple, list]]:
        """(epoch, node, store) of all live stores."""
        epoch = max(0, self.update_no - 1) // self.cfg.max_updates
        return [(n[0], n[1:], store) for n, store in self.past.items()] + [(epoch, n, store) for n, store in self.state.stores.items()]

    def segments(self) -> DataFrame:
        """(epoch, lo, hi, index_bin, pos0, own_bin, is_real, first, n) of the live stores; nodes count from each epoch's start."""
        rows = []
        for epoch, (lo, hi), store in self._live():
            pos = 0
            for k, runs in enumerate(store):
                for own, kind, first, n in runs:
                    rows.append((epoch, lo, hi, k, pos, own, kind == "r", first, n))
                    pos += n
        return self.spark.createDataFrame(rows, "epoch int, lo int, hi int, index_bin int, pos0 long, own_bin int, is_real boolean, first long, n long")

    def view(self) -> DataFrame:
        """(c, bin, est): what is released about all data so far."""
        sums = [sum(self.estimates[epoch, *node][k] for epoch, node, _ in self._live()) for k in range(self.cfg.m)]
        return self.spark.createDataFrame([(self.update_no, k, n) for k, n in enumerate(sums)], "c long, bin int, est long")

    def stores(self) -> DataFrame:
        """Real rows of the live stores with epoch, lo, hi, index_bin, pos."""
        rows = self.spark.read.parquet(f"{self.folder}/rows")
        return P.lay_out(rows, self.segments())
