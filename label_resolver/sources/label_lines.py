"""Label lines as a Python data source: ``spark.read.format("label_lines").load(path)``."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import Row, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[_File]:
        if os.path.isdir(self.path):
            return [_File(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if not f.startswith(("_", "."))]
        return [_File(self.path)]

    def read(self, partition: _File) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as f:
            for line in f:
                line = line.rstrip("\n")
                for i, alias in enumerate(line.split(","), 1):
                    tokens = sorted(set(alias.split()))
                    if tokens:
                        yield line, i, tokens


class _Writer(DataSourceWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, iterator: Iterator[Row]) -> WriterCommitMessage:
        from pyspark import TaskContext

        os.makedirs(self.path, exist_ok=True)
        c = TaskContext.get()
        final = os.path.join(self.path, f"part-{c.partitionId():05d}.txt")
        partial = os.path.join(self.path, f".{c.partitionId()}-{c.taskAttemptId()}")
        with open(partial, "w", encoding="utf-8") as f:
            f.writelines(f"{row[0]}\n" for row in iterator)
        os.replace(partial, final)  # a repeated attempt replaces the file as a whole
        return WriterCommitMessage()


class LabelLines(DataSource):
    """Reads ``entity_key, alias_no, tokens``; writes the first column as lines. For folders that every machine mounts."""

    @classmethod
    def name(cls) -> str:
        return "label_lines"

    def schema(self) -> str:
        return "entity_key string, alias_no int, tokens array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return _Writer(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LabelLines)
