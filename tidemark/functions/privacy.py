"""What a configuration spends, and a ledger of everything that leaves the secure side."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tidemark.config import EngineConfig


def node_epsilon(cfg: EngineConfig) -> float:
    return cfg.epsilon / cfg.budget_parts


def total_epsilon(cfg: EngineConfig) -> float:
    """Budget over all nodes that one record lies in. Above cfg.epsilon with height_rule 'log' where T is a power of b."""
    return node_epsilon(cfg) * cfg.levels


def privacy_loss(cfg: EngineConfig, unit: str = "event", k: int = 1) -> float:
    """Loss for one event, for a window of k updates, or for a user of at most k records."""
    if unit not in ("event", "window", "user"):
        raise ValueError(unit)
    return total_epsilon(cfg) * (1 if unit == "event" else k)


def budget_table(spark: SparkSession, cfg: EngineConfig) -> DataFrame:
    """(strategy, item, epsilon): each release, and each query after it."""
    leaf = cfg.but(height=1)
    rows = [
        ("scan", "point query at an update", cfg.epsilon / cfg.max_updates), ("scan", "range query at an update", cfg.epsilon / cfg.max_updates / cfg.m),
        ("leaf", "histogram of a block", node_epsilon(leaf)), ("leaf", "query", 0.0),
        ("tree", "histogram of a node", node_epsilon(cfg)), ("tree", "all nodes of a record", total_epsilon(cfg)), ("tree", "query", 0.0),
    ]
    return spark.createDataFrame([(a, b, round(e, 9)) for a, b, e in rows], "strategy string, item string, epsilon double")


class LeakLedger:
    """Public artefacts of each update. Sizes must follow from public parameters and synopses."""

    SCHEMA = "update_no long, artifact string, rows long, epsilon double"

    def __init__(self, limit: float | None = None):
        """limit: the budget of one record, which no update's releases may pass: a block lies in one node of each level."""
        self.rows: list[tuple] = []
        self.limit = limit

    def record(self, update_no: int, artifact: str, rows: int, epsilon: float = 0.0) -> None:
        spent = epsilon + sum(r[3] for r in self.rows if r[0] == update_no)
        if self.limit is not None and spent > self.limit + 1e-9:
            raise ValueError(f"update {update_no} would spend {spent} of {self.limit}")
        self.rows.append((update_no, artifact, rows, float(epsilon)))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, self.SCHEMA)


def ledger_of(costs: DataFrame, cfg: EngineConfig) -> DataFrame:
    """(update_no, artifact, rows, epsilon) of bulk-planned updates: synopsis, store and deferred buffer."""
    from pyspark.sql import functions as F

    from tidemark.functions.intervals import power

    b = cfg.branching
    levels = sum((F.pmod(F.col("update_no"), power(b, F.lit(k))) == 0).cast("int") for k in range(cfg.levels))
    make = lambda name, rows, eps: F.struct(F.lit(name).alias("artifact"), rows.cast("long").alias("rows"), eps.alias("epsilon"))
    items = F.array(
        make("synopsis", levels * cfg.m, levels * F.lit(node_epsilon(cfg))), make("upload and tails sorted", F.col("secure_rows"), F.lit(0.0)),
        make("deferred", F.col("deferred_real") + F.col("deferred_dummy"), F.lit(0.0)),
    )
    return costs.select(F.col("update_no").cast("long").alias("update_no"), F.explode(items).alias("i")).select("update_no", "i.artifact", "i.rows", F.round("i.epsilon", 9).alias("epsilon"))
