"""A Spark data source for files of fixed-width flow records: format "flowbin", read and written.

Options: path (a folder that every executor reaches), version (4 or 6), split_bytes. A file is read in splits of whole
records; a task writes one file under a temporary name, and the driver renames what the tasks report at commit.
"""

from __future__ import annotations

import glob
import os
import struct
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from flowengine.sources.rowcodec import ADDRESSES, layout, width

_CODES = {1: "B", 2: "H", 4: "I", 8: "Q"}


def struct_of(version: int) -> tuple[struct.Struct, list[str]]:
    """The record's binary form and its field names."""
    parts, names = ">", []
    for name, size in layout(version):
        parts += f"{size}x" if name is None else "16s" if version == 6 and name in ADDRESSES else _CODES[size]
        names += [] if name is None else [name]
    return struct.Struct(parts), names


def _local(path: str) -> str:
    return "/" + path.removeprefix("file:").lstrip("/") if path.startswith("file:") else path


@dataclass
class Split(InputPartition):
    file: str
    start: int
    stop: int


@dataclass
class Written(WriterCommitMessage):
    temporary: str
    final: str


class FlowFiles(DataSource):
    @classmethod
    def name(cls) -> str:
        return "flowbin"

    def schema(self) -> StructType:
        version = int(self.options.get("version", 4))
        kind = lambda n: BinaryType() if version == 6 and n in ADDRESSES else LongType()
        return StructType([StructField(n, kind(n)) for n in struct_of(version)[1]])

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options)

    def writer(self, schema: StructType, overwrite: bool) -> DataSourceWriter:
        return _Writer(self.options, overwrite)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.version, self.path = int(options.get("version", 4)), _local(options["path"])
        self.split = int(options.get("split_bytes", 64 << 20))

    def partitions(self) -> list[Split]:
        size = width(self.version)
        step = max(1, self.split // size) * size
        return [Split(f, a, min(a + step, end)) for f in sorted(glob.glob(f"{self.path}/*.flow")) for end in [os.path.getsize(f) // size * size] for a in range(0, end, step)]

    def read(self, partition: Split) -> Iterator[tuple]:
        form, _ = struct_of(self.version)
        with open(partition.file, "rb") as f:
            f.seek(partition.start)
            left = partition.stop - partition.start
            while left > 0:
                raw = f.read(min(left, form.size * 8192))
                left -= len(raw)
                yield from form.iter_unpack(raw)


class _Writer(DataSourceWriter):
    def __init__(self, options, overwrite: bool):
        self.version, self.path, self.overwrite = int(options.get("version", 4)), _local(options["path"]), overwrite
        os.makedirs(self.path, exist_ok=True)

    def write(self, rows: Iterator) -> Written:
        form, names = struct_of(self.version)
        token = uuid.uuid4().hex
        temporary = f"{self.path}/.{token}.tmp"
        with open(temporary, "wb") as f:
            for row in rows:
                d = row.asDict()
                f.write(form.pack(*[d.get(n) or (b"\0" * 16 if self.version == 6 and n in ADDRESSES else 0) for n in names]))
        return Written(temporary, f"{self.path}/part-{token}.flow")

    def commit(self, messages: list[Written | None]) -> None:
        old = glob.glob(f"{self.path}/*.flow") if self.overwrite else []
        for m in messages:
            if m is not None:
                os.replace(m.temporary, m.final)
        for f in old:
            os.remove(f)

    def abort(self, messages: list[Written | None]) -> None:
        for m in messages:
            if m is not None and os.path.exists(m.temporary):
                os.remove(m.temporary)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(FlowFiles)
