"""Archive shards as a data source: JSON lines in one file per part, read with the filter on the shard pushed down."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition

from .folders import open_fs


def write_archive(docs: DataFrame, folder: str) -> None:
    """``docs(doc_id, text, source)`` as shards ``source=...`` of JSON lines."""
    docs.select("doc_id", "text", "source").write.partitionBy("source").json(folder)


class ArchiveReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.shard: str | None = None

    def pushFilters(self, filters: list[Filter]):  # noqa: N802 - the interface's name
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("source",):
                self.shard = f.value
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs as pafs

        fs, path = open_fs(self.path)
        found = [x.path for x in fs.get_file_info(pafs.FileSelector(path, recursive=True)) if x.path.endswith(".json")]
        return [InputPartition(x) for x in sorted(found) if self.shard is None or f"/source={self.shard}/" in x]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        fs, _ = open_fs(self.path)
        source = partition.value.split("/source=")[1].split("/")[0]
        with fs.open_input_stream(partition.value) as f:
            for line in f.read().decode().splitlines():
                row = json.loads(line)
                yield row.get("doc_id"), row.get("text"), source


class ArchiveSource(DataSource):
    """``spark.read.format("text_archive").option("path", folder)``"""

    @classmethod
    def name(cls) -> str:
        return "text_archive"

    def schema(self) -> str:
        return "doc_id bigint, text string, source string"

    def reader(self, schema) -> ArchiveReader:
        return ArchiveReader(self.options["path"])


def read_archive(spark: SparkSession, folder: str) -> DataFrame:
    """The archive as rows; the setting lets filters reach Python sources and may change in a running session."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ArchiveSource)
    return spark.read.format("text_archive").option("path", folder).load()
