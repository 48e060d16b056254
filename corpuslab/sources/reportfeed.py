"""A paged report feed as a Spark data source, for batch and streams.

Stands in for a paged HTTP API: each JSON file of a folder is a page, ``{"data": [record, …]}``.
``spark.dataSource.register(ReportFeed)``, then ``format("reportfeed").option("path", folder)``.
"""

from __future__ import annotations

import json
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "report_id long, title string, lang string, body string, countries array<string>"


def _rows(path: str):
    with open(path, encoding="utf-8") as f:
        for record in json.load(f).get("data", []):
            yield (record.get("id"), record.get("title"), record.get("lang"), record.get("body"), record.get("countries") or [])


def _pages(folder: str) -> list[str]:
    return sorted(os.path.join(folder, x) for x in os.listdir(folder) if x.endswith(".json"))


class _Reader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = folder

    def partitions(self):
        return [InputPartition(p) for p in _pages(self.folder)]

    def read(self, partition):
        yield from _rows(partition.value)


class _Stream(DataSourceStreamReader):
    def __init__(self, folder: str):
        self.folder = folder

    def initialOffset(self):
        return {"page": 0}

    def latestOffset(self):
        return {"page": len(_pages(self.folder))}

    def partitions(self, start, end):
        return [InputPartition(p) for p in _pages(self.folder)[start["page"] : end["page"]]]

    def read(self, partition):
        yield from _rows(partition.value)


class ReportFeed(DataSource):
    @classmethod
    def name(cls):
        return "reportfeed"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options["path"])

    def streamReader(self, schema):
        return _Stream(self.options["path"])
