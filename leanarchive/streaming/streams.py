"""Streaming twins: windowed throughput, recrawl deduplication and the partition store with state per file."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from leanarchive.sources.schemas import EVENTS
from leanarchive.sources.shared import shared_folder, written


def event_stream(spark: SparkSession, folder: str, watermark: str = "1 hour") -> DataFrame:
    """events of a folder as a stream with event time."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def throughput(stream: DataFrame, window: str = "1 day", slide: str | None = None) -> DataFrame:
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.groupBy(w.alias("w")).agg(F.count("*").alias("pages")).select(F.col("w.start").alias("start"), "pages")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, events) of sessions that end after a gap."""
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("start"), "events")


def recrawl_dedup(stream: DataFrame, keys: list[str]) -> DataFrame:
    """First delivery of each key inside the watermark."""
    return stream.dropDuplicatesWithinWatermark(keys)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All rows of a finite stream after it has ended, written through a file sink with a checkpoint in the shared folder."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        stream.writeStream.format("parquet").outputMode("append").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")

    def put(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/epoch={epoch}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    written = spark.read.parquet(f"{base}/out")
    last = written.agg(F.max("epoch")).first()[0]
    return written.where(F.col("epoch") == last).drop("epoch")


def serving_entries(records: DataFrame, fetches: DataFrame) -> DataFrame:
    """(url, crawl_ts, container, offset): serving index entries of records (url, hash, container, offset) as they arrive.

    Each micro-batch overwrites its own part, named by the batch, so a batch
    that is run again after a failure adds nothing twice.
    """
    spark = records.sparkSession
    base = f"{shared_folder(spark)}/serving-{uuid.uuid4().hex}"
    asked = written(fetches.groupBy("url", "crawl_ts").agg(F.max("hash").alias("hash")), "versions")

    def add(batch: DataFrame, epoch: int) -> None:
        asked.join(batch, ["url", "hash"]).select("url", "crawl_ts", "container", "offset").write.mode("overwrite").parquet(f"{base}/index/epoch={epoch}")

    records.writeStream.option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return spark.read.parquet(f"{base}/index").drop("epoch")


RECORDS = T.StructType([T.StructField("url", T.StringType()), T.StructField("hash", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("snap", T.LongType()), T.StructField("record_no", T.LongType())])


def missing_parts(stored: list[tuple[int, int]], start: int, end: int) -> list[tuple[int, int]]:
    """Parts of [start, end) that disjoint, sorted stored ranges don't cover."""
    out = []
    for s, e in stored:
        if e <= start or s >= end:
            continue
        if s > start:
            out.append((start, s))
        start = max(start, e)
    if start < end:
        out.append((start, end))
    return out


def merged(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for s, e in sorted(ranges):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], e))
        else:
            out.append((s, e))
    return out


class PartitionStore(StatefulProcessor):
    """Per file version: what is stored, and the next record number. Rows of a batch are taken in crawl order."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.stored = handle.getListState("stored", T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
        self.number = handle.getValueState("number", T.StructType([T.StructField("n", T.LongType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        stored = [tuple(r) for r in self.stored.get()] if self.stored.exists() else []
        number = self.number.get()[0] if self.number.exists() else 0
        batch = pd.concat(list(rows)).sort_values(["crawl_ts", "snap", "start", "end"])
        out = []
        for (_, snap), part in batch.groupby(["crawl_ts", "snap"], sort=True):
            for s, e in merged([(int(a), int(b)) for a, b in zip(part["start"], part["end"], strict=True) if a < b]):
                for a, b in missing_parts(stored, s, e):
                    number += 1
                    out.append((key[0], key[1], a, b, int(snap), number))
                stored = merged([*stored, (s, e)])
        self.stored.put(stored)
        self.number.update((number,))
        yield pd.DataFrame(out, columns=RECORDS.names)

    def close(self) -> None:
        pass


def partition_store(stream: DataFrame) -> DataFrame:
    """Records (url, hash, start, end, snap, record_no) as ranges (url, hash, start, end, snap, crawl_ts) arrive.

    Late snapshots change who owns a byte, never what is stored. Needs the
    RocksDB state store provider.
    """
    return stream.groupBy("url", "hash").transformWithStateInPandas(PartitionStore(), RECORDS, "Append", "None")
