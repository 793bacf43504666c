"""A Python data source for a store of pages kept as JSON lines: one input partition a file."""

from __future__ import annotations

import glob
import gzip
import json
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class PageStore(DataSource):
    """Option path: a folder of .json or .json.gz files on a file system that executors share."""

    @classmethod
    def name(cls) -> str:
        return "page_store"

    def schema(self) -> str:
        return "page_id long, url string"

    def reader(self, schema) -> "_Reader":
        return _Reader(self.options.get("path", ""))


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path.removeprefix("file://").removeprefix("file:")

    def partitions(self) -> list[InputPartition]:
        return [_File(p) for p in sorted(glob.glob(os.path.join(self.path, "*.json*"))) if os.path.getsize(p)] or [_File("")]

    def read(self, partition: _File):
        if not partition.path:
            return
        opened = gzip.open if partition.path.endswith(".gz") else open
        with opened(partition.path, "rt", encoding="utf-8") as f:
            for line in f:
                if line.strip():
                    row = json.loads(line)
                    yield row.get("page_id"), row.get("url")
