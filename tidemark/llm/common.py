"""Shared helpers: the scratch folder, column access that survives odd tables, Arrow batching."""

from __future__ import annotations

import contextlib
import ctypes
import os
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: What the contracts call white space between words: space and the bytes 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = " \t\n\x0b\x0c\r"


def scratch_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. One of our own only where it is unset and everything runs on this machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = os.path.join(tempfile.gettempdir(), f"tidemark-{os.getpid()}")
    return folder.rstrip("/")


#: Paths of this process's scratch tables, in order.
written: list[str] = []


def remove(spark: SparkSession, paths: list[str]) -> None:
    """Deletes scratch tables that nothing will read again."""
    for path in paths:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        if path in written:
            written.remove(path)


def stored(df: DataFrame, name: str, compression: str = "zstd", few: bool = False) -> DataFrame:
    """df written as Parquet to the shared folder and read again: cuts lineage, survives lost executors.

    few: for a row for each source or group, in one file, not one for each shuffle partition.
    """
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    (df.repartition(1) if few else df).write.option("compression", compression).parquet(path)
    written.append(path)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)  # what a lazy result still reads goes with the session's JVM
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """The documents table, null texts as empty ones."""
    df = table(spark, sf_dir, "documents")
    return df.select(*[F.coalesce("text", F.lit("")).alias("text") if c == "text" else F.col(c) for c in columns])


REST = "_tidemark_rest"


def packed(docs: DataFrame, *keep: str) -> DataFrame:
    """docs with the columns in `keep` and all others in one struct, so that their names clash with none of an operator's."""
    others = [F.col(f"`{c}`") for c in docs.columns if c not in keep]
    return docs.select(*keep, F.struct(*others, F.lit(0).alias("_")).alias(REST))


def unpacked(df: DataFrame, docs: DataFrame, *keep: str, **changed) -> DataFrame:
    """df, made from packed(docs, *keep), with the columns of docs; `changed` are new ones by name."""
    column = lambda c: F.col(c) if c in keep else F.col(f"{REST}.`{c}`")
    return df.select(*[changed.get(c, column(c)).alias(c) for c in docs.columns])


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Rows up to which a table of one row for each source or group is broadcast.
MOST_ROWS = 100_000


def few_rows(df: DataFrame) -> DataFrame:
    """df with a hint to broadcast it if it is counted to have at most MOST_ROWS rows; beyond that the join is shuffled. For written tables, which are cheap to count."""
    return F.broadcast(df) if df.count() <= MOST_ROWS else df


#: Bytes that a task should get of an exchange.
TASK_BYTES = 128 << 20


def parts_for(spark: SparkSession, size: int, task: int = TASK_BYTES) -> int:
    """Partitions for an exchange of `size` bytes: as many as the session has for shuffles, more where a task would get more than `task` bytes."""
    return max(shuffle_partitions(spark), -(-int(size) // task))


def text_bytes(df: DataFrame, column: str = "text") -> int:
    """Bytes of all texts: one narrow scan."""
    return df.agg(F.sum(F.octet_length(column).cast("long"))).first()[0] or 0


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most about `limit` bytes of `column`, one row at least.

    Arrow batches count rows, not bytes, so that a batch of very long texts may be huge.
    """
    for batch in batches:
        values, start, held = batch.column(batch.schema.get_field_index(column)), 0, 0
        if values.nbytes <= limit:
            if batch.num_rows:
                yield batch
            continue
        sizes = pa.compute.fill_null(pa.compute.binary_length(values), 0).to_pylist()
        for i, size in enumerate(sizes):
            if i > start and held + size > limit:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += size
        if start < len(sizes):
            yield batch.slice(start)


def in_workers(df: DataFrame, run, shape) -> DataFrame:
    """df.mapInArrow(run, shape), after which the worker gives back the memory that its allocators keep: it waits beside others for its next task.

    Names with dots, which mapInArrow refuses, travel under others; `run` sees and gives the true ones.
    """
    shape = T._parse_datatype_string(shape) if isinstance(shape, str) else shape
    given, made = list(df.columns), list(shape.names)
    plain = lambda names: [f"_{i}_{c.replace('.', '_')}" if "." in c else c for i, c in enumerate(names)]
    odd = plain(given) != given or plain(made) != made

    def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            if odd:
                for batch in run(b.rename_columns(given) for b in batches):
                    yield batch.rename_columns(plain(made))
            else:
                yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # not glibc
                ctypes.CDLL("libc.so.6").malloc_trim(0)

    if not odd:
        return df.mapInArrow(tidy, shape)
    safe = T.StructType([T.StructField(n, f.dataType, True) for n, f in zip(plain(made), shape.fields)])
    return df.toDF(*plain(given)).mapInArrow(tidy, safe).toDF(*made)


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    return ["" if t is None else t for t in batch.column(batch.schema.get_field_index(column)).to_pylist()]


def with_column(batch: pa.RecordBatch, name: str, values: pa.Array) -> pa.RecordBatch:
    """Appends a column, or replaces the one that has the name."""
    names, columns = list(batch.schema.names), list(batch.columns)
    if name in names:
        columns[names.index(name)] = values
    else:
        names.append(name)
        columns.append(values)
    return pa.RecordBatch.from_arrays(columns, names=names)


def schema_with(df: DataFrame, name: str, kind: str, drop: str | None = None):
    """The schema of df with one more column, or with that column's type changed; without `drop`."""
    return schema_plus(df.schema, {name: kind}, drop)


def schema_plus(schema, more: dict[str, str], drop: str | None = None):
    kinds = {k: T._parse_datatype_string(v) for k, v in more.items()}
    fields = [T.StructField(f.name, kinds.get(f.name, f.dataType), True) for f in schema.fields if f.name != drop or f.name in kinds]
    have = {f.name for f in fields}
    return T.StructType(fields + [T.StructField(k, v, True) for k, v in kinds.items() if k not in have])
