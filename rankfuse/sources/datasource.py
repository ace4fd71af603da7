"""A Python data source for banded ranked stores: ``spark.read.format("ranked").option("path", ...)``."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Band(InputPartition):
    def __init__(self, path: str, least: int):
        self.path, self.least = path, least


class RankedReader(DataSourceReader):
    def __init__(self, path: str, least: int):
        self.root, self.least = path.removeprefix("file://"), least

    def partitions(self) -> list[Band]:
        """One task per file, best band first."""
        found = []
        for folder in sorted((f for f in os.listdir(self.root) if f.startswith("band=")), key=lambda f: int(f[5:])):
            full = os.path.join(self.root, folder)
            found += [Band(os.path.join(full, f), self.least) for f in sorted(os.listdir(full)) if f.endswith(".parquet")]
        return found

    def read(self, partition: Band) -> Iterator:
        import pyarrow.parquet as pq

        yield from pq.read_table(partition.path, columns=["key", "grade"], filters=[("grade", ">=", partition.least)], partitioning=None).to_batches()


class RankedSource(DataSource):
    """Options: ``path`` of the store, ``least`` grade to read (files and row groups below are skipped)."""

    @classmethod
    def name(cls) -> str:
        return "ranked"

    def schema(self) -> str:
        return "key bigint, grade bigint"

    def reader(self, schema) -> RankedReader:
        return RankedReader(self.options["path"], int(self.options.get("least", "0")))
