"""A record-container format: files of gzip-free binary records addressed by (container, offset), as a Spark data source.

Writing through the data source needs a folder that driver and executors both
mount; `read_containers` reads from any file system that Spark reads.

A record is a line of JSON header (url, hash, start, length), a line feed, the
body's bytes and a line feed. The reader makes one task per container file; the
writer one container per task, committed by renaming into place.
"""

from __future__ import annotations

import io
import json
import os
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "container string, offset long, url string, hash string, start long, body binary"


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


def records_of(f) -> Iterator[tuple]:
    """(offset, url, hash, start, body) of each record of a binary stream."""
    at = f.tell()
    while header := f.readline():
        h = json.loads(header)
        body = f.read(h["length"])
        f.read(1)
        yield at, h["url"], h["hash"], h["start"], body
        at = f.tell()


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[_File]:
        return [_File(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if f.endswith(".records")]

    def read(self, partition: _File) -> Iterator[tuple]:
        name = os.path.basename(partition.path).removesuffix(".records")
        with open(partition.path, "rb") as f:
            for record in records_of(f):
                yield name, *record


class _Done(WriterCommitMessage):
    def __init__(self, temporary: str, final: str):
        self.temporary, self.final = temporary, final


class _Writer(DataSourceWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, rows) -> _Done:
        os.makedirs(self.path, exist_ok=True)
        name = uuid.uuid4().hex
        done = _Done(os.path.join(self.path, f".{name}.tmp"), os.path.join(self.path, f"{name}.records"))
        with open(done.temporary, "wb") as f:
            for r in rows:
                body = bytes(r["body"])
                f.write(json.dumps({"url": r["url"], "hash": r["hash"], "start": r["start"], "length": len(body)}).encode() + b"\n" + body + b"\n")
        return done

    def commit(self, messages: list[_Done]) -> None:
        for m in messages:
            os.replace(m.temporary, m.final)

    def abort(self, messages: list[_Done]) -> None:
        for m in messages:
            if m and os.path.exists(m.temporary):
                os.remove(m.temporary)


class RecordContainers(DataSource):
    """format("record-containers"): option path, a folder that driver and executors share."""

    @classmethod
    def name(cls) -> str:
        return "record-containers"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> _Reader:
        return _Reader(self.options["path"])

    def writer(self, schema, overwrite: bool) -> _Writer:
        return _Writer(self.options["path"])


def read_containers(spark: SparkSession, path: str) -> DataFrame:
    """The records of all containers of a folder on any file system, one container's bytes in memory at a time."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.records").load(path).select("path", "content")

    def run(batches):
        for batch in batches:
            for name, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                rows = []
                for record in records_of(io.BytesIO(content.as_buffer())):
                    rows.append((os.path.basename(name).removesuffix(".records"), *record))
                    if sum(len(r[5]) for r in rows[-64:]) > 4 << 20 or len(rows) == 4096:
                        yield _batch(rows)
                        rows = []
                if rows:
                    yield _batch(rows)

    return files.mapInArrow(run, SCHEMA)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["container", "offset", "url", "hash", "start", "body"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RecordContainers)
