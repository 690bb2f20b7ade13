"""A Spark data source for mesh files: spark.read.format("mesh_elements").option("path", ...) reads element lists in parts.

The file is one element a line, an id and four nodes, as mesh generators write them; lines that begin with # are left out, and so is a first line
that holds the count. Options: path (a folder of files that every executor sees, or one file), base (number of the first node, 0 or 1).
"""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Bytes of a file that one partition reads.
PART_BYTES = 64 << 20


class _Part(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        self.path, self.start, self.stop = path, start, stop


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.base = options["path"], int(options.get("base", "0"))
        self.bytes = int(options.get("part_bytes", str(PART_BYTES)))

    def partitions(self) -> list[_Part]:
        files = [self.path] if os.path.isfile(self.path) else sorted(os.path.join(self.path, f) for f in os.listdir(self.path) if not f.startswith((".", "_")))
        return [_Part(f, at, at + self.bytes) for f in files for at in range(0, max(1, os.path.getsize(f)), self.bytes)]

    def read(self, part: _Part) -> Iterator[tuple]:
        """The lines that begin in the part."""
        with open(part.path, "rb") as f:
            if part.start:
                f.seek(part.start - 1)
                f.readline()
            while f.tell() < part.stop:
                line = f.readline()
                if not line:
                    break
                words = line.split()
                if len(words) >= 5 and not words[0].startswith(b"#"):
                    elem, *nodes = (int(w) for w in words[:5])
                    yield (elem, *(n - self.base for n in nodes))


class MeshElements(DataSource):
    @classmethod
    def name(cls) -> str:
        return "mesh_elements"

    def schema(self) -> str:
        return "elem_id long, n0 long, n1 long, n2 long, n3 long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MeshElements)
