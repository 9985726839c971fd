"""Sources with fixed schemas: the given tables, owners' uploads in any common form, files as they arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

_TYPES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
    "benchmark": "item_id long, text string",
    "pages": "page_id long, url string, html string",
    "embeddings": "vec_id long, embedding array<float>, label int",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table. Its schema is public and fixed: files that lack a column of it fail here, not in a query."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in _TYPES:
        missing = [f.name for f in T._parse_datatype_string(_TYPES[name]).fields if f.name not in df.columns]
        if missing:
            raise ValueError(f"{name} lacks {missing}")
    return df


def read_upload(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """An owner's upload as CSV (with header), JSON lines, Parquet or ORC, under the public schema: nothing is inferred."""
    if fmt not in ("csv", "json", "parquet", "orc"):
        raise ValueError(fmt)
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True, mode="FAILFAST") if fmt == "csv" else reader.format(fmt).load(path)


def rows_upload(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def stream_upload(spark: SparkSession, folder: str, schema: str, files_per_batch: int = 1) -> DataFrame:
    """Files that appear in a folder, as a stream; each micro-batch is an upload."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def lengthened(df: DataFrame, times: int, key: str, step: int = 10**9) -> DataFrame:
    """df copied `times` times with shifted keys, for runs longer than the data."""
    from pyspark.sql import functions as F

    return df.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumn(key, F.col(key) + F.col("_copy") * step).drop("_copy")
