"""A reusable format as a Spark data source: lines of key=value pairs, read in one partition per file and written per task."""

from __future__ import annotations

import os
import uuid

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.types import StructType


class PairLines(DataSource):
    """format("pairs"): every line is field=value;field=value. The schema is given by the user; values are strings."""

    @classmethod
    def name(cls) -> str:
        return "pairs"

    def schema(self) -> str:
        return "line string"

    def reader(self, schema: StructType) -> PairReader:
        return PairReader(self.options["path"], schema.names)

    def writer(self, schema: StructType, overwrite: bool) -> PairWriter:
        return PairWriter(self.options["path"], schema.names)


class PairReader(DataSourceReader):
    def __init__(self, path: str, names: list[str]):
        self.path, self.names = path, names

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(f) for f in sorted(os.listdir(self.path)) if f.endswith(".pairs")]

    def read(self, partition: InputPartition):
        with open(os.path.join(self.path, partition.value)) as f:
            for line in f:
                found = dict(p.split("=", 1) for p in line.rstrip("\n").split(";") if "=" in p)
                yield tuple(found.get(n) for n in self.names)


class PairWriter(DataSourceWriter):
    def __init__(self, path: str, names: list[str]):
        self.path, self.names = path, names

    def write(self, rows) -> WriterCommitMessage:
        os.makedirs(self.path, exist_ok=True)
        part = os.path.join(self.path, f"part-{uuid.uuid4().hex}")
        with open(part + ".tmp", "w") as f:
            for r in rows:
                f.write(";".join(f"{n}={v}" for n, v in zip(self.names, r, strict=True) if v is not None) + "\n")
        os.replace(part + ".tmp", part + ".pairs")  # a failed task leaves no part behind
        return WriterCommitMessage()
