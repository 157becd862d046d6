"""Snapshots as a data source: spark.read.format("hashgraph").option("path", folder).

The folder holds Parquet of instance=<n> partitions with version, path and content. With the option
push=true, equality on instance is pushed to the reader, which then opens that partition's files
alone; Spark asks for spark.sql.python.filterPushdown.enabled then, so `read` sets the option by that
setting. Without it Spark filters afterwards. Files are listed and opened by Arrow's file systems (a
plain path or a URI such as hdfs:// or s3://), so the folder must be on one that executors share; a
folder without any such file is an error.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition
from pyspark.sql.types import StructType

SCHEMA = "instance int, version int, path string, content binary"


class File(InputPartition):
    def __init__(self, name: str, instance: int):
        super().__init__(name)
        self.name, self.instance = name, instance


def _open(path: str):
    """Arrow's file system for a path or URI, and the path within it."""
    from pyarrow import fs

    if "://" not in path and not path.startswith("file:"):
        return fs.LocalFileSystem(), path
    return fs.FileSystem.from_uri(path if "://" in path else path.replace("file:", "file://", 1))


class Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.instance = path, None

    def partitions(self) -> list[File]:
        from pyarrow import fs

        system, folder = _open(self.path)
        names = [f.path for f in system.get_file_info(fs.FileSelector(folder, recursive=True)) if f.path.endswith(".parquet")]
        found = [File(n, int(m[1])) for n in sorted(names) if (m := re.search(r"/instance=(\d+)/[^/]*$", n))]
        if not found:
            raise FileNotFoundError(f"no instance=<n> folder with Parquet files under {self.path}")
        return [f for f in found if self.instance is None or f.instance == self.instance]

    def read(self, partition: File):
        import pyarrow as pa
        import pyarrow.parquet as pq

        if partition is None or not partition.name:  # Spark asks so where no partition is left
            return
        system, _ = _open(self.path)
        with system.open_input_file(partition.name) as f:
            for batch in pq.ParquetFile(f).iter_batches(columns=["version", "path", "content"]):
                first = pa.array([partition.instance] * batch.num_rows, pa.int32())
                yield pa.RecordBatch.from_arrays([first, *batch.columns], ["instance", "version", "path", "content"])


class PushingReader(Reader):
    """Takes equality on instance from Spark's filters."""

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("instance",):
                self.instance = f.value
            else:
                yield f


class HashGraphSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "hashgraph"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> Reader:
        push = self.options.get("push", "false").lower() == "true"
        return (PushingReader if push else Reader)(self.options["path"])


def read(spark: SparkSession, path: str) -> DataFrame:
    """The snapshots under path; filters on instance are pushed where the session allows pushing to Python sources."""
    spark.dataSource.register(HashGraphSource)
    push = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    return spark.read.format("hashgraph").option("path", path).option("push", push).load()
