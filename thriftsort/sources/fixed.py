"""Fixed-width records: a Python data source that reads and writes files of 100-byte records
(10 bytes of key, 90 of payload), split at multiples of the record's size."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

KEY, RECORD = 10, 100


class Slice(InputPartition):
    def __init__(self, path: str, start: int, end: int):
        self.path, self.start, self.end = path, start, end


class FixedReader(DataSourceReader):
    def __init__(self, options):
        self.folder = options["path"]
        self.records = int(options.get("recordsPerSplit", 1_000_000))

    def partitions(self) -> list[Slice]:
        out = []
        for name in sorted(os.listdir(self.folder)):
            path = os.path.join(self.folder, name)
            size = os.path.getsize(path)
            if not name.endswith(".rec"):
                continue
            if size % RECORD:
                raise ValueError(f"{path} holds a broken record")
            step = self.records * RECORD
            out += [Slice(path, a, min(a + step, size)) for a in range(0, size, step)]
        return out

    def read(self, part: Slice) -> Iterator[tuple]:
        with open(part.path, "rb") as f:
            f.seek(part.start)
            for _ in range(part.start, part.end, RECORD):
                rec = f.read(RECORD)
                yield rec[:KEY], rec[KEY:]


class FixedWriter(DataSourceWriter):
    def __init__(self, options):
        self.folder = options["path"]

    def write(self, rows) -> WriterCommitMessage:
        from pyspark import TaskContext

        os.makedirs(self.folder, exist_ok=True)
        task = TaskContext.get()
        final = os.path.join(self.folder, f"part-{task.partitionId():05d}.rec")
        with open(f"{final}.{task.taskAttemptId()}", "wb") as f:
            for key, payload in rows:
                rec = bytes(key) + bytes(payload)
                if len(rec) != RECORD:
                    raise ValueError("a record needs 10 and 90 bytes")
                f.write(rec)
        os.replace(f.name, final)
        return WriterCommitMessage()


class FixedWidth(DataSource):
    """format("fixed100"); the folder must be one that driver and executors share."""

    @classmethod
    def name(cls) -> str:
        return "fixed100"

    def schema(self) -> str:
        return "key binary, payload binary"

    def reader(self, schema) -> FixedReader:
        return FixedReader(self.options)

    def writer(self, schema, overwrite: bool) -> FixedWriter:
        return FixedWriter(self.options)
