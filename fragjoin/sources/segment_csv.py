"""CSV byte ranges as a Spark source: ``spark.read.format("segment_csv")``.

A range need not begin at a record: a record belongs to the range that holds its first byte, so any
cut of the file into ranges yields each record once. Options: ``path``, ``parts`` (ranges of
the whole file), or ``lo`` and ``hi`` for one range, ``sep``, ``empty`` (text that stands for null,
default the empty field). A schema must be given; nothing is inferred. Records hold no quoted line breaks.
"""

from __future__ import annotations

import datetime
import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from fragjoin.plans.scratch import ship


class ByteRange(InputPartition):
    def __init__(self, path: str, lo: int, hi: int):
        self.path, self.lo, self.hi = path, lo, hi


def ranges(size: int, parts: int) -> list[tuple[int, int]]:
    return [(size * i // parts, size * (i + 1) // parts) for i in range(parts)]


def records(path: str, lo: int, hi: int) -> Iterator[bytes]:
    """Records whose first byte is in [lo, hi): the range and the rest of its last record are read."""
    if hi <= lo:
        return
    with open(path, "rb") as f:
        if lo:
            f.seek(lo - 1)
            f.readline()  # ends at the first record that starts in the range
        while f.tell() < hi:
            line = f.readline()
            if not line:
                return
            yield line.rstrip(b"\r\n")


def _parser(kind: str):
    kind = kind.lower()
    if kind in ("bigint", "long", "int", "integer", "smallint", "tinyint"):
        return int
    if kind in ("double", "float"):
        return float
    if kind.startswith("timestamp"):
        return datetime.datetime.fromisoformat
    if kind == "date":
        return datetime.date.fromisoformat
    return str


class SegmentCsv(DataSource):
    @classmethod
    def name(cls) -> str:
        return "segment_csv"

    def schema(self):
        raise ValueError("segment_csv needs a schema: nothing is inferred")

    def reader(self, schema):
        return SegmentReader(self.options, schema)


class SegmentReader(DataSourceReader):
    def __init__(self, options, schema):
        self.path, self.sep, self.empty = options["path"], options.get("sep", ","), options.get("empty", "")
        self.parts, self.lo, self.hi = int(options.get("parts", 1)), options.get("lo"), options.get("hi")
        self.parsers = [_parser(f.dataType.simpleString()) for f in schema.fields]

    def _files(self) -> list[str]:
        if os.path.isdir(self.path):
            return sorted(os.path.join(self.path, f) for f in os.listdir(self.path) if not f.startswith(("_", ".")))
        return [self.path]

    def partitions(self):
        out = []
        for f in self._files():
            size = os.path.getsize(f)
            cuts = [(int(self.lo or 0), int(self.hi if self.hi is not None else size))] if self.lo is not None or self.hi is not None else ranges(size, self.parts)
            out += [ByteRange(f, lo, min(hi, size)) for lo, hi in cuts]
        return out

    def read(self, partition: ByteRange):
        for line in records(partition.path, partition.lo, partition.hi):
            fields = line.decode().split(self.sep)
            if len(fields) != len(self.parsers):
                raise ValueError(f"a record of {partition.path} has {len(fields)} fields, the schema {len(self.parsers)}")
            yield tuple(None if v == self.empty else p(v) for v, p in zip(fields, self.parsers, strict=True))


def register(spark) -> None:
    ship(spark)
    spark.dataSource.register(SegmentCsv)


def export(df, path: str) -> None:
    """A table as header-less CSV that this source reads back."""
    df.write.option("header", "false").option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss").csv(path)
