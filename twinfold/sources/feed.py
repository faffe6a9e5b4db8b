"""A change feed of documents as a Spark data source, for batch reads and for streams.

The feed is a folder of Parquet files; file order is name order. ``spark.read`` takes all of it, ``spark.readStream``
takes it in steps of ``filesPerStep`` files, each a partition of its own. A step is a range of file numbers, so a
step repeated after a failure reads the same rows. Files are only added, never changed, and sort after those there.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "op string, doc_id bigint, text string, seq bigint"
COLUMNS = ["op", "doc_id", "text", "seq"]


@dataclass
class FeedFile(InputPartition):
    path: str


def feed_files(uri: str) -> list[str]:
    from pyarrow import fs

    system, root = fs.FileSystem.from_uri(uri)
    found = system.get_file_info(fs.FileSelector(root))
    return sorted(f.path for f in found if f.is_file and f.base_name.endswith(".parquet"))


def feed_batches(uri: str, path: str):
    """Record batches of one file, a row group at a time."""
    import pyarrow.parquet as pq
    from pyarrow import fs

    system, _ = fs.FileSystem.from_uri(uri)
    with system.open_input_file(path) as f:
        yield from pq.ParquetFile(f).iter_batches(batch_size=1000, columns=COLUMNS)


class FeedReader(DataSourceReader):
    def __init__(self, uri: str):
        self.uri = uri

    def partitions(self):
        return [FeedFile(f) for f in feed_files(self.uri)]

    def read(self, partition):
        if partition is not None:
            yield from feed_batches(self.uri, partition.path)


class FeedStreamReader(DataSourceStreamReader):
    def __init__(self, uri: str, step: int):
        self.uri, self.step, self.at = uri, step, 0

    def initialOffset(self):
        return {"files": 0}

    def latestOffset(self):
        self.at = min(len(feed_files(self.uri)), self.at + self.step)
        return {"files": self.at}

    def partitions(self, start, end):
        self.at = max(self.at, end["files"])
        return [FeedFile(f) for f in feed_files(self.uri)[start["files"] : end["files"]]]

    def read(self, partition):
        yield from feed_batches(self.uri, partition.path)


class ChangeFeed(DataSource):
    """Options: ``path`` (a URI), ``filesPerStep`` (default 1)."""

    @classmethod
    def name(cls) -> str:
        return "change_feed"

    def schema(self) -> str:
        return SCHEMA

    def _uri(self) -> str:
        path = self.options["path"]
        return path if "://" in path else "file://" + path.removeprefix("file:")

    def reader(self, schema):
        return FeedReader(self._uri())

    def streamReader(self, schema):
        return FeedStreamReader(self._uri(), int(self.options.get("filesPerStep", "1")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ChangeFeed)
