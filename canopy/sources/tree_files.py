"""A Python data source for files with one bracket tree per line, one partition per file, with size filters pushed down."""

from __future__ import annotations

import glob
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from canopy.sources.parse import bracket


class TreeFileSource(DataSource):
    """spark.read.format("bracket_trees").load(folder): tree_id (file number and line), n, labels, depths."""

    @classmethod
    def name(cls) -> str:
        return "bracket_trees"

    def schema(self) -> str:
        return "tree_id bigint, n int, labels array<string>, depths array<int>"

    def reader(self, schema) -> DataSourceReader:
        # pushed filters need spark.sql.python.filterPushdown.enabled, so they are asked for by an option
        return (_FilteringReader if self.options.get("pushdown", "").lower() == "true" else _Reader)(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.low, self.high = path, 0, 2**31 - 1

    def partitions(self):
        files = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition((k, f)) for k, f in enumerate(files)]

    def read(self, partition):
        number, path = partition.value
        with open(path, encoding="utf-8") as f:
            for line_no, line in enumerate(f):
                if line.strip():
                    labels, depths = bracket(line.rstrip("\n"))
                    if self.low <= len(labels) <= self.high:
                        yield ((number << 32) + line_no, len(labels), labels, depths)


class _FilteringReader(_Reader):
    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, GreaterThanOrEqual) and f.attribute == ("n",):
                self.low = max(self.low, f.value)
            elif isinstance(f, LessThanOrEqual) and f.attribute == ("n",):
                self.high = min(self.high, f.value)
            else:
                yield f
