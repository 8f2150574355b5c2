"""A Python data source for change logs kept as JSON lines, one folder per version bucket.

It reads folders that every machine mounts (the shared folder of the cluster); bounds on the version
that a query states are pushed down and keep folders outside them from being listed as partitions.
"""

from __future__ import annotations

import glob
import json
import os
import re
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType

from querydelta.changelog import BUCKET


def mounted(path: str) -> str:
    """The path without the scheme of local files; other schemes are refused."""
    plain = re.sub(r"^file:/*", "/", path)
    if "://" in plain:
        raise ValueError(f"{path} is not a mounted folder")
    return plain


class LogFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class LogReader(DataSourceReader):
    def __init__(self, path: str, schema: StructType):
        self.path, self.names = mounted(path), [f.name for f in schema.fields]
        self.low, self.high = float("-inf"), float("inf")

    def pushFilters(self, filters: list) -> Iterator:
        """Bounds narrow the folders read; all filters are returned, so Spark checks the rows again."""
        for f in filters:
            if getattr(f, "attribute", None) == ("_ver",):
                if isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                    self.low = max(self.low, f.value)
                elif isinstance(f, (LessThan, LessThanOrEqual)):
                    self.high = min(self.high, f.value)
            yield f

    def partitions(self) -> list[InputPartition]:
        folders = [(int(d.rsplit("=", 1)[1]), d) for d in glob.glob(f"{self.path}/{BUCKET}=*")]
        return [LogFile(p) for v, d in sorted(folders) if self.low <= v <= self.high for p in sorted(glob.glob(os.path.join(d, "*.json")))]

    def read(self, partition: LogFile) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as lines:
            for line in lines:
                row = json.loads(line)
                yield tuple(row.get(n) for n in self.names)


class LogSource(DataSource):
    """format("querydelta_log"), with a schema given by the caller and buckets one version wide."""

    @classmethod
    def name(cls) -> str:
        return "querydelta_log"

    def reader(self, schema: StructType) -> LogReader:
        return LogReader(self.options["path"], schema)
