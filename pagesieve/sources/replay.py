"""A data source that replays a spool of JSON-lines files at a set rate, for repeatable streams and batches.

    spark.dataSource.register(ReplaySource)
    spark.read.format("replay").option("path", folder).load()
    spark.readStream.format("replay").option("path", folder).option("files", "2").load()

The spool must be visible to driver and executors, as a shared folder is; each file is one partition.
"""

from __future__ import annotations

import json
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "doc_id long, url string, mimetype string, text string"


def _rows(path: str):
    with open(path, encoding="utf-8") as lines:
        for line in lines:
            if line.strip():
                x = json.loads(line)
                yield (x.get("doc_id"), x.get("url"), x.get("mimetype"), x.get("text"))


def _files(path: str) -> list[str]:
    return sorted(os.path.join(path, n) for n in os.listdir(path) if n.endswith(".jsonl"))


class ReplaySource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "replay"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)

    def streamReader(self, schema) -> DataSourceStreamReader:  # noqa: N802
        return _StreamReader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]

    def partitions(self):
        return [InputPartition(f) for f in _files(self.path)]

    def read(self, partition):
        return _rows(partition.value)


class _StreamReader(DataSourceStreamReader):
    """Offsets count files; a batch takes at most ``files`` of them."""

    def __init__(self, options):
        self.path, self.most = options["path"], int(options.get("files", "1"))
        self.reached = 0

    def initialOffset(self) -> dict:  # noqa: N802
        return {"file": 0}

    def latestOffset(self) -> dict:  # noqa: N802
        self.reached = min(len(_files(self.path)), self.reached + self.most)
        return {"file": self.reached}

    def partitions(self, start: dict, end: dict):
        return [InputPartition(f) for f in _files(self.path)[start["file"] : end["file"]]]

    def read(self, partition):
        return _rows(partition.value)

    def commit(self, end: dict) -> None:
        pass
