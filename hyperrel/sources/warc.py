"""Web archives as a Python data source, and a writer for tests.

An archive is a sequence of gzip members, one a record, as the standard layout has it. A file is split at member
boundaries: a split starts at the first member whose header lies at or after its offset, so one large archive feeds many
tasks. A task seeks to its split and inflates member by member from a bounded buffer; nothing larger than a record is held.
Paths are those of any file system that Arrow knows (file:, hdfs:, s3:, gs:, abfs:). Failed tasks read their split again;
the task scheduler is the work queue."""

from __future__ import annotations

import gzip
import os
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

MAGIC = b"\x1f\x8b\x08"
SCHEMA = "doc_key long, url string, body string"
BUFFER = 1 << 20


def file_system(path: str) -> tuple[pafs.FileSystem, str]:
    """The file system of a path or URI, and the path on it."""
    if "://" in path or path.startswith("file:"):
        return pafs.FileSystem.from_uri("file:///" + path[5:].lstrip("/") if path.startswith("file:") else path)
    return pafs.LocalFileSystem(), os.path.abspath(path)


class Split(InputPartition):
    def __init__(self, path: str, start: int, end: int):
        self.path, self.start, self.end = path, start, end


def members(f, start: int, end: int, buffer: int = BUFFER) -> Iterator[bytes]:
    """The inflated members of a file that begin in [start, end)."""
    f.seek(start)
    at, data = start, b""  # data begins at offset `at`
    while True:
        found = data.find(MAGIC)
        while found < 0:
            if at + len(data) >= end + len(MAGIC) - 1:
                return
            tail = data[-(len(MAGIC) - 1) :] if data else b""
            at += len(data) - len(tail)
            more = f.read(buffer)
            if not more:
                return
            data = tail + more
            found = data.find(MAGIC)
        at, data = at + found, data[found:]
        if at >= end:
            return
        z, out, used = zlib.decompressobj(31), [], 0  # used: bytes of the member behind `data`
        held, feed = [data], data
        try:
            while not z.eof:
                out.append(z.decompress(feed))
                if z.eof:
                    break
                feed = f.read(buffer)
                if not feed:
                    break
                held.append(feed)
        except zlib.error:  # the magic bytes inside a member
            data = b"".join(held)[1:]
            at += 1
            continue
        yield b"".join(out)
        used = sum(map(len, held)) - len(z.unused_data)
        at, data = at + used, z.unused_data


def records(path: str, start: int, end: int, buffer: int = BUFFER) -> Iterator[tuple[int, str, str]]:
    """(doc_key, url, body) of the records whose member begins in [start, end)."""
    system, name = file_system(path)
    with system.open_input_file(name) as f:
        for raw in members(f, start, end, buffer):
            head, _, body = raw.partition(b"\r\n\r\n")
            fields = dict(line.split(": ", 1) for line in head.decode("utf-8", "replace").split("\r\n") if ": " in line)
            if "WARC-Target-URI" in fields:
                number = fields.get("WARC-Record-ID", "0").strip("<>").rpartition(":")[2]
                yield int(number) if number.isdigit() else zlib.crc32(number.encode()), fields["WARC-Target-URI"], body[: int(fields["Content-Length"])].decode("utf-8", "replace")


class WarcReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.path, self.split_bytes = options["path"], int(options.get("splitbytes", 128 << 20))

    def partitions(self) -> list[InputPartition]:
        system, name = file_system(self.path)
        prefix = self.path.split("://")[0] + "://" if "://" in self.path and not self.path.startswith("file:") else ""
        found = system.get_file_info(pafs.FileSelector(name))
        return [Split(prefix + x.path, i, min(x.size, i + self.split_bytes)) for x in sorted(found, key=lambda x: x.path) if x.path.endswith(".warc.gz") for i in range(0, x.size, self.split_bytes)]

    def read(self, partition: Split) -> Iterator[tuple]:
        yield from records(partition.path, partition.start, partition.end)


class WarcSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> WarcReader:
        return WarcReader(self.options)


def read_warc(spark: SparkSession, path: str, split_bytes: int = 128 << 20) -> DataFrame:
    spark.dataSource.register(WarcSource)
    return spark.read.format("warc").option("splitbytes", split_bytes).load(path)


def write_warc(pages: DataFrame, path: str) -> int:
    """Writes (doc_key, url, body) as one archive a partition in a shared folder; returns the number of records."""
    file_system(path)[0].create_dir(file_system(path)[1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        n, part = 0, TaskContext.get().partitionId()
        system, base = file_system(path)
        tmp = f"{base}/{part}.tmp-{TaskContext.get().taskAttemptId()}"
        with system.open_output_stream(tmp) as f:
            for b in batches:
                for r in b.to_pylist():
                    body = (r["body"] or "").encode("utf-8")
                    head = f"WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:{r['doc_key']}>\r\nWARC-Target-URI: {r['url']}\r\nContent-Length: {len(body)}\r\n\r\n"
                    f.write(gzip.compress(head.encode("utf-8") + body + b"\r\n\r\n", mtime=0))
                    n += 1
        system.move(tmp, f"{base}/{part:05d}.warc.gz")  # a repeated task replaces its file
        yield pa.RecordBatch.from_arrays([pa.array([n])], ["n"])

    return pages.select("doc_key", "url", "body").mapInArrow(run, "n long").groupBy().sum("n").first()[0] or 0
