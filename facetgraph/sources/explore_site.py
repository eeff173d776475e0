"""A data source `explore_site`: the links of a crawl that lies in Parquet files, in batch or file by file as a stream.

Option path names the folder, by path or by a URI that pyarrow.fs knows; all executors must reach it. One partition
reads one file in record batches, so memory is bounded by a batch."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "src string, dst string, anchor string, block string, heading string"
COLUMNS = ["src", "dst", "anchor", "block", "heading"]


def _files(path: str) -> list[str]:
    """The Parquet files below path, in order of their names."""
    from pyarrow import fs

    files, root = fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)
    found = files.get_file_info(fs.FileSelector(root, recursive=True))
    return sorted(f.path for f in found if f.is_file and f.path.endswith(".parquet"))


def _batches(path: str, file: str) -> Iterator:
    from pyarrow import fs
    from pyarrow import parquet as pq

    files = fs.FileSystem.from_uri(path)[0] if "://" in path or path.startswith("file:") else fs.LocalFileSystem()
    with files.open_input_file(file) as f:
        yield from pq.ParquetFile(f).iter_batches(batch_size=8192, columns=COLUMNS)


class LinkReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        return [InputPartition(f) for f in _files(self.path)] or [InputPartition(None)]

    def read(self, partition):
        if partition.value is not None:
            yield from _batches(self.path, partition.value)


class LinkStreamReader(DataSourceStreamReader):
    """The offset is the name of the last file read; files must appear in order of their names."""

    def __init__(self, path: str):
        self.path = path

    def initialOffset(self):
        return {"after": ""}

    def latestOffset(self):
        return {"after": max(_files(self.path), default="")}

    def partitions(self, start, end):
        return [InputPartition(f) for f in _files(self.path) if start["after"] < f <= end["after"]]

    def read(self, partition):
        yield from _batches(self.path, partition.value)

    def commit(self, end):
        pass


class ExploreSite(DataSource):
    @classmethod
    def name(cls):
        return "explore_site"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return LinkReader(self.options["path"])

    def streamReader(self, schema):
        return LinkStreamReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ExploreSite)
