"""Streaming twins equal their batch forms."""

import datetime

from pyspark.sql import functions as F
from reference import sequential_store

from leanarchive.streaming import streams

DAY = datetime.datetime(2020, 1, 1)


def test_store_over_several_batches(spark, tmp_path):
    """Ranges arriving in crawl order over files: the same records as the sequential procedure."""
    rows = [("u", "h", 0, 10, DAY, 1), ("u", "h", 5, 15, DAY, 2), ("v", "h", 3, 4, DAY, 2), ("u", "h", 2, 30, DAY + datetime.timedelta(days=1), 3), ("v", "h", 0, 9, DAY + datetime.timedelta(days=1), 3), ("u", "h", 2, 30, DAY + datetime.timedelta(days=2), 4)]
    schema = "url string, hash string, start long, end long, crawl_ts timestamp, snap long"
    for i, part in enumerate((rows[:3], rows[3:5], rows[5:])):
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
        got = streams.drained(streams.partition_store(source)).collect()
    finally:
        spark.conf.set(provider, before)
    assert sorted((r["url"], r["hash"], r["start"], r["end"], r["snap"]) for r in got) == sorted(sequential_store([(a, b, c, d, str(e), f) for a, b, c, d, e, f in rows]))


def test_closed_windows_only(spark, sf_dir):
    closed = streams.drained(streams.throughput(streams.event_stream(spark, sf_dir)), "append").collect()
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    every = {r["d"]: r["n"] for r in e.groupBy(F.date_trunc("day", "ts").cast("timestamp").alias("d")).agg(F.count("*").alias("n")).collect()}
    assert closed and all(every[r["start"]] == r["pages"] for r in closed) and len(closed) < len(every) + 1
