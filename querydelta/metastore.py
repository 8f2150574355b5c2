"""Small facts about watches, kept as one JSON file each in the shared storage."""

from __future__ import annotations

import json
import re
import uuid

from pyspark.sql import SparkSession


class Metastore:
    """Each change of a fact is a file with a new number, written beside and renamed to a name that
    nothing has; the newest is the one that counts and older ones are removed after it is there.  So
    whenever a writer is lost, readers see the old or the new state."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        jvm = spark._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(path).getFileSystem(spark._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path(path))

    def _files(self) -> dict[str, list[int]]:
        """Numbers of the files of each name, rising."""
        out: dict[str, list[int]] = {}
        for s in self._fs.listStatus(self._path(self.path)):
            if m := re.fullmatch(r"(\w[\w-]*)\.(\d+)\.json", s.getPath().getName()):
                out.setdefault(m[1], []).append(int(m[2]))
        return {n: sorted(v) for n, v in out.items()}

    def _file(self, name: str, number: int):
        return self._path(f"{self.path}/{name}.{number}.json")

    def get(self, name: str) -> dict | None:
        numbers = self._files().get(name)
        if not numbers:
            return None
        stream = self._fs.open(self._file(name, numbers[-1]))
        try:
            return json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()

    def put(self, name: str, value: dict) -> None:
        numbers = self._files().get(name, [])
        number = numbers[-1] + 1 if numbers else 1
        new = self._path(f"{self.path}/_{name}.{uuid.uuid4().hex}")
        out = self._fs.create(new, True)
        out.write(bytearray(json.dumps(value).encode()))
        out.close()
        if not self._fs.rename(new, self._file(name, number)):
            self._fs.delete(new, False)
            raise RuntimeError(f"another writer changed {name}")
        for old in numbers:
            self._fs.delete(self._file(name, old), False)

    def names(self) -> list[str]:
        return sorted(self._files())

    def delete(self, path: str) -> None:
        self._fs.delete(self._path(path), True)
