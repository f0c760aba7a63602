"""A Spark data source for line logs of I/O calls: `run handle task micros seq op file amount`, tab separated, `-` for none."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "run_id string, handle string, task string, ts_us bigint, seq bigint, op string, file string, amount bigint"


class SyscallLogSource(DataSource):
    """`spark.read.format("syscall_log").load(path)` for a file, or several separated by commas; one partition per file. For files that executors can open; logs in an object store go through ``sources.trace``."""

    @classmethod
    def name(cls) -> str:
        return "syscall_log"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.paths = path.split(",")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in self.paths]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.value, encoding="utf-8") as f:
            for line in f:
                c = [None if x == "-" else x for x in line.rstrip("\n").split("\t")]
                if len(c) == 8:
                    yield c[0], c[1], c[2], int(c[3]), int(c[4]), c[5], c[6], None if c[7] is None else int(c[7])
