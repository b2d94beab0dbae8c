"""A Python data source for phrase blocks as plain files: fixed-width records, zero-padded.

It is for exchanging blocks with other programs over a mounted folder; inside Spark the block
lives in a table (``functions.phrases.encode_block``).
"""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage


@dataclass
class Range(InputPartition):
    """Records [first, last) of the file."""

    first: int
    last: int


class RecordReader(DataSourceReader):
    def __init__(self, path: str, size: int, rows: int):
        self.path, self.size, self.rows = path, size, rows

    def partitions(self):
        total = os.path.getsize(self.path) // self.size
        return [Range(at, min(at + self.rows, total)) for at in range(0, total, self.rows)] or [Range(0, 0)]

    def read(self, part: Range):
        with open(self.path, "rb") as f:
            f.seek(part.first * self.size)
            for at in range(part.first, part.last):
                yield at + 1, f.read(self.size).rstrip(b"\x00").decode("utf-8")


@dataclass
class Written(WriterCommitMessage):
    count: int


class RecordWriter(DataSourceWriter):
    """Each row goes to its own place in one file, so tasks and retries may come in any order."""

    def __init__(self, path: str, size: int, overwrite: bool):
        self.path, self.size = path, size
        if overwrite and os.path.exists(path):
            os.remove(path)
        open(path, "ab").close()

    def write(self, rows):
        count = 0
        with open(self.path, "r+b") as f:
            for row in rows:
                text = row["phrase"].encode("utf-8")
                if len(text) > self.size:
                    raise ValueError(f"phrase does not fit its record: {row['phrase']}")
                f.seek((row["phrase_id"] - 1) * self.size)
                f.write(text.ljust(self.size, b"\x00"))
                count += 1
        return Written(count)


class PhraseRecords(DataSource):
    """Options: path, size (bytes of a record, 50), rows (records of one task, 100000)."""

    @classmethod
    def name(cls) -> str:
        return "phrase_records"

    def schema(self) -> str:
        return "phrase_id long, phrase string"

    def reader(self, schema):
        return RecordReader(self.options["path"], int(self.options.get("size", 50)), int(self.options.get("rows", 100_000)))

    def writer(self, schema, overwrite: bool):
        return RecordWriter(self.options["path"], int(self.options.get("size", 50)), overwrite)
