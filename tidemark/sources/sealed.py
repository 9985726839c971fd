"""A Python data source for a store written by the engine: spark.read.format("sealed_store").load(folder).

Filters on `bin` reach the reader, which opens only the files of one update at a time and the rows of the wanted bins. It lists and reads with
pyarrow, from local paths and from any file system that pyarrow knows by URI (file, hdfs, s3, gs); folders that only Spark reads go through `GrowingEngine.stores`.
"""

from __future__ import annotations

import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual


class UpdatePart(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)


class SealedStore(DataSource):
    @classmethod
    def name(cls) -> str:
        return "sealed_store"

    def schema(self):
        return self.options.get("schema", "bin int, rank long, event_id long, value double")

    def reader(self, schema):
        return SealedReader(self.options["path"], [f.name for f in schema.fields])


class SealedReader(DataSourceReader):
    _KINDS = ((EqualTo, "__eq__"), (GreaterThan, "__gt__"), (GreaterThanOrEqual, "__ge__"), (LessThan, "__lt__"), (LessThanOrEqual, "__le__"))

    def __init__(self, path: str, columns: list[str]):
        self.path, self.columns, self.wanted = path.rstrip("/"), columns, []

    def pushFilters(self, filters):
        for f in filters:
            kind = next((op for cls, op in self._KINDS if isinstance(f, cls)), None)
            if f.attribute == ("bin",) and kind:
                self.wanted.append((kind, f.value))
            elif isinstance(f, In) and f.attribute == ("bin",):
                self.wanted.append(("isin", list(f.value)))
            else:
                yield f

    def partitions(self):
        files, root = _file_system(self.path)
        found = files.get_file_info(fs.FileSelector(f"{root}/rows", allow_not_found=True))
        return [UpdatePart(f.path) for f in sorted(found, key=lambda f: f.path) if f.base_name.startswith("update_no=")] or [UpdatePart("")]

    def read(self, partition):
        if not partition.value:  # a store without updates
            return
        keep = None
        for op, value in self.wanted:
            one = getattr(ds.field("bin"), op)(value)
            keep = one if keep is None else keep & one
        files, _ = _file_system(self.path)
        yield from ds.dataset(partition.value, format="parquet", filesystem=files).to_table(columns=self.columns, filter=keep).to_batches()


def _file_system(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path or URI, and the path in it."""
    return fs.FileSystem.from_uri(path) if ":/" in path else (fs.LocalFileSystem(), path)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a reader with pushFilters needs it
    spark.dataSource.register(SealedStore)
