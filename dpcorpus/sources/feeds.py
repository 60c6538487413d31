"""A Python data source: a synthetic feed of canary texts, for tests of ingest and audits."""

from __future__ import annotations

import hashlib

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class CanaryFeed(DataSource):
    """Options: rows, partitions, words (space-separated), key. Rows are a function of key and number."""

    @classmethod
    def name(cls) -> str:
        return "canary_feed"

    def schema(self) -> str:
        return "doc_id bigint, text string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))


class _Reader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.rows, self.parts = int(options.get("rows", 100)), int(options.get("partitions", 4))
        self.words, self.key = options.get("words", "alpha beta gamma").split(), options.get("key", "feed")

    def partitions(self):
        return [InputPartition((self.rows * i // self.parts, self.rows * (i + 1) // self.parts)) for i in range(self.parts)]

    def read(self, partition):
        for i in range(*partition.value):
            h = hashlib.sha256(f"{self.key}|{i}".encode()).digest()
            yield i, " ".join(self.words[b % len(self.words)] for b in h[: 4 + h[0] % 12])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CanaryFeed)
