"""File formats, serving tables and a location feed."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition
from pyspark.sql.types import StructType

from .store import shared_folder

FORMATS = ("parquet", "csv", "json", "orc", "text")


def read(spark: SparkSession, path: str, kind: str, schema: StructType | str | None = None) -> DataFrame:
    """A folder of files with an explicit schema, so that nothing is read to infer one."""
    if kind not in FORMATS:
        raise ValueError(kind)
    reader = spark.read if schema is None or kind == "text" else spark.read.schema(schema)
    return reader.format(kind).option("header", "true").load(path)


def write(df: DataFrame, path: str, kind: str) -> None:
    if kind not in FORMATS:
        raise ValueError(kind)
    df.write.format(kind).option("header", "true").save(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """The rows written to the shared folder in a format, and read again."""
    path = f"{shared_folder(df.sparkSession)}/format-{uuid.uuid4().hex}"
    write(df, path, kind)
    return read(df.sparkSession, path, kind, df.schema)


def save_by_level(model: DataFrame, path: str) -> None:
    """A pyramid's models in a folder for each level: a query of one influence level reads no other."""
    from ..functions.cells import level_of

    model.withColumn("level", level_of("cid")).repartition("level", "cid").sortWithinPartitions("cid", "nbr").write.partitionBy("level").parquet(path)


def save_bucketed(df: DataFrame, name: str, keys: tuple[str, ...], buckets: int = 16) -> None:
    """A table bucketed and sorted by keys: joins on them need no exchange of this side."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


class _Part(InputPartition):
    def __init__(self, file: str):
        self.file = file


class _Feed:
    """Lines of user_id, milliseconds, event_id, x, y in files of a folder, in order of their names."""

    def __init__(self, options):
        self.folder = options["path"]

    def files(self) -> list[str]:
        import os

        return sorted(f for f in os.listdir(self.folder) if f.endswith(".tsv"))

    def rows(self, file: str):
        import datetime
        import os

        with open(os.path.join(self.folder, file)) as lines:
            for line in lines:
                user, ms, event, x, y = map(int, line.split("\t"))
                yield user, datetime.datetime.fromtimestamp(ms / 1000, datetime.timezone.utc), event, x, y


class _Reader(DataSourceReader):
    def __init__(self, feed: _Feed):
        self.feed = feed

    def partitions(self):
        return [_Part(f) for f in self.feed.files()]

    def read(self, partition):
        yield from self.feed.rows(partition.file)


class _StreamReader(DataSourceStreamReader):
    """The offset is the number of files taken; a file is one partition, read again alike after a failure."""

    def __init__(self, feed: _Feed):
        self.feed = feed

    def initialOffset(self):
        return {"files": 0}

    def latestOffset(self):
        return {"files": len(self.feed.files())}

    def partitions(self, start, end):
        return [_Part(f) for f in self.feed.files()[start["files"] : end["files"]]]

    def read(self, partition):
        yield from self.feed.rows(partition.file)


class LocationFeed(DataSource):
    """spark.read / readStream .format("location_feed").load(folder): moves of users, whole or as they come in."""

    @classmethod
    def name(cls):
        return "location_feed"

    def schema(self):
        return "user_id long, ts timestamp, event_id long, x int, y int"

    def reader(self, schema):
        return _Reader(_Feed(self.options))

    def streamReader(self, schema):
        return _StreamReader(_Feed(self.options))
