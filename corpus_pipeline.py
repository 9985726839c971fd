"""A training corpus from raw documents: rules, near copies, repeated passages, the mix, token ids.

Each stage takes what its predecessor kept, written as Parquet and read again; all but the last return
documents. A stage's texts may differ from the table's (the third removes passages).

Defined results: a null text has no words and goes with the rules' base check; so do empty ones. Of a group of near copies the smallest doc_id stays (a null one
after all others), of rows of one id that differ in text each is judged by its own text, of equal rows one stays. Passages go from all but the smallest
document; rows of one id are not smaller than each other. Ties of the mix go by doc_id, then size. An empty table gives an empty result. Texts of any length are
processed whole; columns beyond those of documents pass through all stages but the last, whatever their names.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tidemark.llm import bpe, common, mixing, quality, simhash, substrings
from tidemark.llm.common import scratch_dir, table

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", quality.pipeline_quality),
    ("near_duplicates", simhash.pipeline_near_duplicates),
    ("substrings", substrings.pipeline_substrings),
    ("mix", mixing.pipeline_mix),
    ("tokens", bpe.pipeline_encode),
]

#: Stages 2 and 5 hash and encode in ways that SQL lacks; tests/llm compare the whole run with a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage. What the stages wrote on the way is deleted as soon as the next one has read it."""
    docs, last = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES:
        before = len(common.written)
        path = f"{scratch_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        common.remove(spark, [*last, *common.written[before:]])
        last = [path]
    return docs
