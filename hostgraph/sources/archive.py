"""Crawl archives (WARC files, plain or gzip) as a Python data source: ``spark.read.format("crawl_archive").load(path)``."""

from __future__ import annotations

import gzip
import io
from collections.abc import Iterator
from typing import BinaryIO

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

RECORDS = T.StructType([T.StructField("file", T.StringType()), T.StructField("place", T.LongType()), T.StructField("record_type", T.StringType()), T.StructField("target_uri", T.StringType()), T.StructField("date", T.StringType()), T.StructField("headers", T.StringType()), T.StructField("payload", T.BinaryType())])


class ArchiveFile(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


class ArchiveReader(DataSourceReader):
    """One task a file, which is read record by record: a task holds one record, however long the file is. Only the list of files is on the driver.

    With the option ``record_type`` payloads of other records are passed over; Spark's own pushdown to Python sources is off by default.
    """

    def __init__(self, path: str, kind: str | None = None):
        self.path, self.kind = path, kind

    def partitions(self) -> list[ArchiveFile]:
        from pyarrow import fs

        store, inner = located(self.path)
        found = store.get_file_info(inner)
        if found.type == fs.FileType.NotFound:
            raise FileNotFoundError(self.path)
        files = [found] if found.is_file else [x for x in store.get_file_info(fs.FileSelector(inner, recursive=True)) if x.is_file]
        head = self.path.removesuffix(inner)
        return [ArchiveFile(head + x.path) for x in sorted(files, key=lambda x: x.path) if x.path.removesuffix(".gz").endswith(".warc")]

    def read(self, partition: ArchiveFile | None) -> Iterator[tuple]:
        if partition is None:  # Spark's way of saying that there are no files
            return
        store, inner = located(partition.path)
        with store.open_input_stream(inner, compression=None) as raw:
            stream = gzip.GzipFile(fileobj=raw) if inner.endswith(".gz") else raw
            with io.BufferedReader(Raw(stream), 1 << 20) as source:
                for place, (kind, uri, date, headers, payload) in enumerate(records(source, self.kind)):
                    if self.kind in (None, kind):
                        yield partition.path, place, kind, uri, date, headers, payload


class ArchiveSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "crawl_archive"

    def schema(self) -> T.StructType:
        return RECORDS

    def reader(self, schema: T.StructType) -> ArchiveReader:
        if not self.options.get("path"):
            raise ValueError("crawl_archive needs a path")
        return ArchiveReader(self.options["path"], self.options.get("record_type"))


class Raw(io.RawIOBase):
    """What has only ``read`` as a raw stream, to be buffered."""

    def __init__(self, source):
        self.source = source

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        data = self.source.read(len(into))
        into[: len(data)] = data
        return len(data)


def located(path: str):
    """The store of a path or URI and the path in it; any store that pyarrow knows."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


def records(source: BinaryIO, kind: str | None = None) -> Iterator[tuple[str | None, str | None, str | None, str, bytes | None]]:
    """``type, target URI, date, header text, payload`` of each record. An empty file has none; a record cut short, or without a length, is an error, as what follows cannot be found.

    Names of header fields are compared without case, the first of a repeated one counts. With ``kind`` the payloads of
    records of other types are passed over and null.
    """
    while line := source.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not the start of a record: {line[:40]!r}")
        lines = [line]
        while (line := source.readline()).strip():
            lines.append(line)
        fields: dict[str, str] = {}
        for each in lines[1:]:
            name, _, value = each.decode("utf-8", "replace").partition(":")
            fields.setdefault(name.strip().lower(), value.strip())
        if not fields.get("content-length", "").isdigit():
            raise ValueError(f"a record without a length: {lines[0][:40]!r}")
        left, found = int(fields["content-length"]), fields.get("warc-type")
        if kind in (None, found):
            payload = source.read(left)
            left -= len(payload)
        else:
            payload = None
            while left and (part := source.read(min(left, 1 << 20))):
                left -= len(part)
        if left:
            raise ValueError(f"a record ends {left} bytes early")
        yield found, fields.get("warc-target-uri"), fields.get("warc-date"), b"".join(lines).decode("utf-8", "replace"), payload


def read_archives(spark: SparkSession, path: str, record_type: str | None = None) -> DataFrame:
    """``file, place, record_type, target_uri, date, headers, payload`` of the records (of one type, if given) in the .warc and .warc.gz files under ``path``; ``place`` counts all of a file's records from 0."""
    spark.dataSource.register(ArchiveSource)
    reader = spark.read.format(ArchiveSource.name())
    return (reader.option("record_type", record_type) if record_type else reader).load(path)
