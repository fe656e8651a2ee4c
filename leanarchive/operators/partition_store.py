"""The partition store: each file version as disjoint ranges, each stored by the first snapshot that needs it."""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from leanarchive.operators import ranges

KEYS = list(ranges.KEYS)


#: Bytes of a file whose ranges meet in one task; ranges are cut at its multiples and joined again.
BLOCK = 1 << 16


def sweep(rows: Iterable[tuple]) -> Iterator[tuple]:
    """(key, start, end, owner) of maximal runs of bytes with one owner, of rows (key, start, end, owner) sorted by key and start.

    One pass with a heap of the owners of ranges that reach here; it holds the
    ranges over one byte and takes n log n steps for n ranges.
    """
    key, at, heap, run = None, 0, [], None

    def advance(to):
        """Runs up to position `to` of the open key."""
        nonlocal at, run
        while heap and at < to:
            owner, end = heap[0]
            if end <= at:
                heapq.heappop(heap)
                continue
            stop = min(end, to)
            if run is not None and run[1] == at and run[2] == owner:
                run = (run[0], stop, owner)
            else:
                if run is not None:
                    yield (key, *run)
                run = (at, stop, owner)
            at = stop
        at = max(at, to)

    for k, start, end, owner in rows:
        if k != key:
            yield from advance(float("inf"))
            if run is not None:
                yield (key, *run)
            key, at, heap, run = k, start, [], None
        yield from advance(start)
        heapq.heappush(heap, (owner, end))
    yield from advance(float("inf"))
    if run is not None:
        yield (key, *run)


def build(needed: DataFrame, block: int = BLOCK) -> DataFrame:
    """(url, hash, start, end, snap, crawl_ts, record_no): the records that storing snapshots in crawl order would make.

    First-toucher sweep: a byte belongs to the earliest (crawl_ts, snap) whose
    ranges hold it; a record is a maximal run of bytes with one owner. Equal
    ranges collapse to their first owner before the only large shuffle, so a
    library on every page sends a handful of rows. Files are swept in blocks of
    bytes, so a file's ranges spread over tasks; inside a block different
    ranges may be many, and are swept in one sorted pass. Runs are merged across
    blocks. Touching ranges of different owners stay separate, as they lie in
    different containers.
    """
    firsts = needed.select(*KEYS, F.greatest("start", F.lit(0).cast("long")).alias("start"), "end", "crawl_ts", "snap").where("start < end").groupBy(*KEYS, "start", "end").agg(F.min(F.struct("crawl_ts", "snap")).alias("owner"))
    blocks = F.explode(F.sequence(F.expr(f"start div {block}"), F.expr(f"(end - 1) div {block}"))).alias("block")
    parts = firsts.select("*", blocks).select(*KEYS, "block", F.greatest("start", F.col("block") * block).alias("start"), F.least("end", (F.col("block") + 1) * block).alias("end"), "owner.crawl_ts", "owner.snap")
    dealt = parts.repartition(*KEYS, "block").sortWithinPartitions(*KEYS, "block", "start")
    names = [*KEYS, "start", "end", "crawl_ts", "snap"]
    schema = needed.select(*KEYS, "start", "end", "crawl_ts", "snap").limit(0).withColumns({"start": F.lit(0).cast("long"), "end": F.lit(0).cast("long")}).schema
    n = len(KEYS)

    def run(batches):
        def rows():
            for batch in batches:
                for *key, block_no, start, end, ts, snap in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    yield (*key, block_no), start, end, (ts, snap)

        kept = []
        for key, start, end, owner in sweep(rows()):
            kept.append((*key[:n], start, end, *owner))
            if len(kept) == 50_000:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*kept, strict=True), kinds, strict=True)], names=names)
                kept = []
        if kept:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*kept, strict=True), kinds, strict=True)], names=names)

    kinds = to_arrow_schema(schema).types
    segments = dealt.select(*KEYS, "block", "start", "end", "crawl_ts", "snap").mapInArrow(run, schema).select(*KEYS, "start", "end", F.struct("crawl_ts", "snap").alias("owner"))
    order = W.partitionBy(*KEYS).orderBy("start")
    fresh = F.lag("end").over(order).isNull() | (F.lag("end").over(order) != F.col("start")) | (F.lag("owner").over(order) != F.col("owner"))
    numbered = segments.withColumn("fresh", fresh).withColumn("record_no", F.count_if("fresh").over(order.rowsBetween(W.unboundedPreceding, 0)))
    return numbered.groupBy(*KEYS, "record_no").agg(F.min("start").alias("start"), F.max("end").alias("end"), F.first("owner").alias("owner")).select(*KEYS, "start", "end", "owner.snap", "owner.crawl_ts", "record_no")


def append(index: DataFrame, batch: DataFrame) -> DataFrame:
    """Records that a later batch adds to an index; only files the batch touches are read. A batch that was added before adds nothing.

    New ranges are what the batch needs beyond what is stored, owned by the
    first of its snapshots; numbers continue after the file's last.
    """
    touched = index.join(batch.select(*KEYS).distinct(), KEYS, "left_semi")
    missing = ranges.subtract(batch, touched, KEYS)
    parts = batch.select(*KEYS, F.col("start").alias("b_start"), F.col("end").alias("b_end"), "snap", "crawl_ts").join(missing, KEYS).where("b_start < end and start < b_end")
    clipped = parts.select(*KEYS, F.greatest("start", "b_start").alias("start"), F.least("end", "b_end").alias("end"), "snap", "crawl_ts")
    last = touched.groupBy(*KEYS).agg(F.max("record_no").alias("last"))
    return build(clipped).join(last, KEYS, "left").withColumn("record_no", F.col("record_no") + F.coalesce("last", F.lit(0))).drop("last")
