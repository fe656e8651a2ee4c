"""Substring deduplication by bucket-pointer refinement.

A byte is removed if a string of `window` bytes that covers it also starts
earlier, in a smaller identifier's text or sooner in the same text. Only the
order of suffixes up to that depth matters, so suffixes fall into buckets of
equal beginnings, and a bucket points to its first member. Buckets of eight
bytes are refined by the buckets at later offsets, and what comes out is used
again in the next step: to q bytes (a quarter of the window), 2 q, 4 q. Bucket
numbers come from content, so equal strings have equal ones everywhere, and
only sorting members of a bucket together needs an exchange. Strings alone in
their bucket leave at once.

1. Each window is represented by its smallest q-gram bucket (leftmost of
   equals), so equal windows have equal representatives; consecutive windows
   with the same one are a run. Runs are sorted by q-gram bucket, then by the
   bucket of the run's whole bytes (refined from those at its later offsets) and
   its place around the representative. A bucket of one run holds no repeat. Of
   runs that agree in all, the first is the pointer and the others repeat.
2. First runs of shared buckets may still repeat in part. They are cut into
   chunks of up to eight windows at fixed places around the representative. All
   windows of a chunk share its core, whose bucket is refined as before; a
   window is then the core and seven single bytes around it. Chunks are sorted
   by core, windows inside by those very bytes, and all but the first repeat.

Hot buckets: what repeats inside a batch is settled there and goes no further.
Where one batch has more than `LOCAL` different runs of a bucket, one of them
speaks for the bucket and the others are dealt by their whole bytes. Runs of
such buckets, or of buckets with more than `MOST` different runs, are hot (that
is a property of the bucket, so equal windows agree in it): their windows are
dealt one by one by core and bytes. So no bucket gathers in one task.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.llm.tables import map_arrow, written
from leanarchive.llm.textbytes import U64, column, eights, mix, pieces, slices

WINDOW = 100
#: Different runs of one bucket that stay together, in one batch and in all.
LOCAL, MOST = 64, 4096
CHUNK = 8
#: Bytes of texts whose arrays are in memory at a time.
SLICE = 1 << 19
#: What is known of a row: nothing yet, it repeats, it speaks for a hot bucket, it is of a hot bucket.
ASK, REPEAT, SPEAKS, HOT = 0, 1, 2, 3


def paired(near: np.ndarray, far: np.ndarray) -> np.ndarray:
    """Buckets refined by the buckets at a later offset."""
    return mix(near * U64(0xD6E8FEB86659FD93) + mix(far))


def grams(data: np.ndarray, q: int) -> np.ndarray:
    """Bucket of the q bytes from each position on: eight bytes as they are, then doubled until q is reached."""
    bucket, depth = eights(data), min(8, q)
    bucket = bucket & (U64(0xFFFFFFFFFFFFFFFF) >> U64(64 - 8 * depth))
    bucket = bucket[: max(0, len(data) - depth + 1)]
    while depth < q:
        step = min(depth, q - depth)
        bucket = paired(bucket[: max(0, len(bucket) - step)], bucket[step:])
        depth += step
    return mix(bucket)


def deep(gram: np.ndarray, at: np.ndarray, steps: tuple[int, int, int]) -> np.ndarray:
    """Bucket of the bytes from `at` on that q-grams there and at three later offsets cover."""
    return paired(paired(gram[at], gram[at + steps[0]]), paired(gram[at + steps[1]], gram[at + steps[2]]))


def sliding_least(key: np.ndarray, width: int) -> np.ndarray:
    """Least of each `width` consecutive keys."""
    got, size = key, 1
    while 2 * size <= width:
        got = np.minimum(got[: len(got) - size], got[size:])
        size *= 2
    rest = width - size
    return np.minimum(got[: len(got) - rest], got[rest:]) if rest else got


def representatives(gram: np.ndarray, q: int, window: int) -> np.ndarray:
    """Position of each window's smallest q-gram bucket, leftmost of equals."""
    key = (mix(gram) & U64(0xFFFFFFFF00000000)) | np.arange(len(gram), dtype=np.uint64)
    return (sliding_least(key, window - q + 1) & U64(0xFFFFFFFF)).astype(np.int64)


def window_runs(data: np.ndarray, offsets: np.ndarray, window: int):
    """(text, start in it, windows, q-gram bucket, bucket of the run's bytes and place) of each run of windows with one representative."""
    q = window // 4
    if len(data) < window:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    gram = grams(data, q)
    least = representatives(gram, q, window)
    inside = np.zeros(len(least) + 1, dtype=np.int32)
    first, last = offsets[:-1], offsets[1:] - window
    ok = last >= first
    np.add.at(inside, first[ok], 1)
    np.add.at(inside, last[ok] + 1, -1)
    valid = np.cumsum(inside[:-1]) > 0
    edge = np.zeros(len(least), dtype=bool)
    edge[first[ok]] = True
    begin = valid & (edge | np.concatenate(([True], ~valid[:-1] | (least[1:] != least[:-1]))))
    end = valid & np.concatenate((begin[1:] | ~valid[1:], [True]))
    s, e = np.flatnonzero(begin), np.flatnonzero(end)
    at = least[s]
    # the first and the last window cover a run
    whole = paired(deep(gram, s, (q, 2 * q, 3 * q)), deep(gram, e, (q, 2 * q, 3 * q)))
    whole = mix(whole + mix(((e - s) * window + at - s).astype(np.uint64)))
    row = np.searchsorted(offsets, s, side="right") - 1
    return row, s - offsets[row], e - s + 1, gram[at], whole


def bounded_runs(data: np.ndarray, offsets: np.ndarray, window: int):
    """window_runs of all texts, about SLICE bytes at a time; long texts are cut, each window being in one part."""
    for first, last in pieces(offsets, SLICE):
        low, high = int(offsets[first]), int(offsets[last])
        for a in range(low, high, 2 * SLICE) if last - first == 1 else (low,):
            b = min(high, a + 2 * SLICE + window - 1) if last - first == 1 else high
            at = np.array([0, b - a]) if last - first == 1 else offsets[first : last + 1] - low
            row, start, *rest = window_runs(data[a:b], at, window)
            yield first + row, start + (a - low if last - first == 1 else 0), *rest


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64) if x.dtype == np.uint64 else x.astype(np.int64, copy=False)


def spans(doc: np.ndarray, start: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, start, n) of windows with neighbours joined."""
    if not len(doc):
        return doc, start, n
    order = np.lexsort((start, doc))
    doc, start, n = doc[order], start[order], n[order]
    new = np.ones(len(doc), dtype=bool)
    new[1:] = (doc[1:] != doc[:-1]) | (start[1:] != start[:-1] + n[:-1])
    first = np.flatnonzero(new)
    return doc[first], start[first], np.add.reduceat(n, first)


def met(keys: list[np.ndarray], doc: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first of each kind, those that repeat it elsewhere) of rows sorted by keys, then place."""
    new = np.zeros(len(doc), dtype=bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    lead = np.maximum.accumulate(np.where(new, np.arange(len(doc)), 0))
    return new, ~new & ((doc != doc[lead]) | (start != start[lead]))


RUN = "bucket long, whole long, doc_id long, start int, n int, state int"


def runs_of(docs: DataFrame, window: int) -> DataFrame:
    """(bucket, whole, doc_id, start, n, state) of runs; those that repeat inside a batch are joined to spans."""

    def run(batches):
        np.seterr(over="ignore")
        for batch in slices(batches, 1):
            ids = batch.column(0).to_numpy()
            parts = [[ids[row], start, n, signed(bucket), signed(whole)] for row, start, n, bucket, whole in bounded_runs(*column(batch.column(1)), window)]
            doc, start, n, bucket, whole = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64),) * 5
            order = np.lexsort((start, doc, whole, bucket))
            doc, start, n, bucket, whole = (x[order] for x in (doc, start, n, bucket, whole))
            first, again = met([bucket, whole], doc, start)
            gone = spans(doc[again], start[again], n[again])
            doc, start, n, bucket, whole = (x[first] for x in (doc, start, n, bucket, whole))
            edge = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1]))) if len(bucket) else np.zeros(0, np.int64)
            size = np.diff(np.concatenate((edge, [len(bucket)])))
            state = np.where(np.repeat(size > LOCAL, size), HOT, ASK)
            state[edge[size > LOCAL]] = SPEAKS
            none = np.zeros(len(gone[0]), np.int64)
            columns = [np.concatenate(x) for x in ((bucket, none), (whole, none), (doc, gone[0]), (start, gone[1]), (n, gone[2]), (state, none + REPEAT))]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns[:3]] + [pa.array(x.astype(np.int32)) for x in columns[3:]], names=["bucket", "whole", "doc_id", "start", "n", "state"])

    return map_arrow(docs.select("doc_id", "text"), run, RUN)


SPAN = "doc_id long, start int, n int, state int"


def _spans_batch(doc, start, n, state) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(doc), *(pa.array(x.astype(np.int32)) for x in (start, n, state))], names=["doc_id", "start", "n", "state"])


def shared_runs(rows: DataFrame) -> DataFrame:
    """(doc_id, start, n, state) of runs that repeat (REPEAT) and of first ones that may repeat in part (ASK, or HOT).

    Streams partitions sorted by (bucket, whole, place); of the bucket that is
    still open it holds at most MOST first runs and a batch.
    """

    def run(batches):
        kept = np.zeros((0, 6), np.int64)
        hot = False  # the open bucket is known to be hot: kept holds its last first run alone, and that was given
        for batch in batches:
            if not batch.num_rows:
                continue
            m = np.stack([batch.column(k).to_numpy().astype(np.int64) for k in range(6)], axis=1)
            known = m[:, 5] == REPEAT
            if known.any():
                yield _spans_batch(*m[known, 2:5].T, m[known, 5])
                m = m[~known]
                if not len(m):
                    continue
            before, m = len(kept), np.concatenate([kept, m])
            first, again = met([m[:, 0], m[:, 1]], m[:, 2], m[:, 3])
            if again.any():
                yield _spans_batch(*spans(*m[again, 2:5].T), np.full(len(spans(*m[again, 2:5].T)[0]), REPEAT))
            loud = m[:, 5] >= SPEAKS
            edge = np.flatnonzero(np.concatenate(([True], m[1:, 0] != m[:-1, 0])))
            size = np.diff(np.concatenate((edge, [len(m)])))
            number = np.repeat(np.arange(len(edge)), size)
            different = np.bincount(number, weights=first)
            heated = (np.bincount(number, weights=loud) > 0) | (different > MOST)
            if hot:
                heated[0] = True
            shared = heated | (different > 1)
            last = len(edge) - 1
            give = first & shared[number] & ((number < last) | heated[number])
            if hot:
                give[:before] = False
            yield _spans_batch(*m[give, 2:5].T, np.where(heated[number[give]], HOT, ASK))
            hot = bool(heated[last])
            kept = m[first & (number == last)]
            if hot:
                kept = kept[-1:]
        if not hot and len(kept) > 1:
            yield _spans_batch(*kept[:, 2:5].T, np.full(len(kept), ASK))

    deal = F.when(F.col("state") == REPEAT, F.xxhash64("doc_id", "start")).when(F.col("state") == HOT, F.xxhash64("bucket", "whole")).otherwise(F.col("bucket"))
    return map_arrow(rows.repartition(deal).sortWithinPartitions("bucket", "whole", "doc_id", "start").select("bucket", "whole", "doc_id", "start", "n", "state"), run, SPAN)


def window_keys(left: np.ndarray, right: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The bytes around the core of a window that starts j bytes before it, and j."""
    of_right = U64(0xFFFFFFFFFFFFFFFF) >> (U64(8) + U64(8) * j.astype(np.uint64))
    return (right & of_right) | (left & ~of_right & U64(0x00FFFFFFFFFFFFFF)) | (j.astype(np.uint64) << U64(56))


CHUNKS = "bucket long, doc_id long, start int, n int, j int, around_left long, around_right long"


def _segments(row, start, n, hot, size, window):
    """(row, start, windows) of stretches of neighbouring runs, of bounded length, and whether each window in turn is hot."""
    n = np.minimum(n, size[row] - window + 1 - start)
    ok = n > 0
    row, start, n, hot = row[ok], start[ok], n[ok], hot[ok]
    order = np.lexsort((start, row))
    row, start, n, hot = row[order], start[order], n[order], hot[order]
    new = np.ones(len(row), dtype=bool)
    much = np.cumsum(n) >> 16
    new[1:] = (row[1:] != row[:-1]) | (start[1:] != start[:-1] + n[:-1]) | (much[1:] != much[:-1])
    first = np.flatnonzero(new)
    return row[first], start[first], np.add.reduceat(n, first) if len(first) else n, np.repeat(hot, n)


def chunks_of(open_runs: DataFrame, docs: DataFrame, window: int) -> DataFrame:
    """(bucket, doc_id, start, n, j, around_left, around_right): the chunks of these runs, and each window of hot ones, by the bucket of their core.

    j is how far before the core the first window starts.
    """
    lists = open_runs.groupBy("doc_id").agg(F.collect_list(F.struct("start", "n", "state")).alias("runs"))
    joined = docs.select("doc_id", "text").join(lists, "doc_id").select("doc_id", "text", F.col("runs.start").alias("starts"), F.col("runs.n").alias("ns"), F.col("runs.state").alias("states"))
    names = ["bucket", "doc_id", "start", "n", "j", "around_left", "around_right"]
    q, width = window // 4, CHUNK - 1
    core = window - width

    def cut(data, seg_at, seg_n, hot):
        """Chunks of windows of some stretches of data: (stretch, window in it, windows, j, core, left, right)."""
        length = seg_n + window - 1
        to = np.cumsum(length) - length
        took = data[np.repeat(seg_at - to, length) + np.arange(length.sum())]
        took = np.concatenate((np.zeros(8, np.uint8), took))
        to = to + 8
        seg = np.repeat(np.arange(len(seg_n)), seg_n)
        here = np.repeat(to - (np.cumsum(seg_n) - seg_n), seg_n) + np.arange(seg_n.sum())
        gram = grams(took, q)
        at = representatives(gram, q, window)[here]
        part = (at - here) // CHUNK
        new = np.ones(len(here), dtype=bool)
        new[1:] = (seg[1:] != seg[:-1]) | (at[1:] != at[:-1]) | (part[1:] != part[:-1]) | hot[1:] | hot[:-1]
        s = np.flatnonzero(new)
        n = np.diff(np.concatenate((s, [len(here)])))
        low = at[s] - part[s] * CHUNK
        raw = eights(took)
        left, right, j = raw[low - width], raw[np.minimum(low + core, len(raw) - 1)], low - here[s]
        bucket = deep(gram, low, (q, 2 * q, core - q))
        alone = hot[s]
        bucket[alone] = mix(bucket[alone] ^ mix(window_keys(left[alone], right[alone], j[alone])))
        return seg[s], here[s] - to[seg[s]], n, j, bucket, left, right, alone

    def run(batches):
        np.seterr(over="ignore")
        for batch in slices(batches, 1, 4 * SLICE):
            data, offsets = column(batch.column(1))
            ids = batch.column(0).to_numpy()
            row = np.repeat(np.arange(batch.num_rows), np.diff(batch.column(2).offsets.to_numpy()))
            start, n, state = (batch.column(k).flatten().to_numpy().astype(np.int64) for k in (2, 3, 4))
            row, start, n, hot = _segments(row, start, n, state == HOT, np.diff(offsets), window)
            ends = np.concatenate(([0], np.cumsum(n)))
            for a, b in pieces(ends, SLICE):
                seg, off, count, j, bucket, left, right, alone = cut(data, offsets[row[a:b]] + start[a:b], n[a:b], hot[ends[a] : ends[b]])
                doc, place = ids[row[a:b][seg]], start[a:b][seg] + off
                if alone.any():
                    # of a hot window the first in this stretch is enough to find others, and the rest repeat: both are settled by key
                    key = window_keys(left, right, j)
                    order = np.lexsort((place, doc, key, bucket))
                    first, again = met([bucket[order], key[order]], doc[order], place[order])
                    surely = np.zeros(len(doc), dtype=bool)
                    surely[order[again]] = True
                    surely &= alone
                    count = np.where(surely, -count, count)
                yield pa.RecordBatch.from_arrays([pa.array(signed(bucket)), pa.array(doc), *(pa.array(x.astype(np.int32)) for x in (place, count, j)), pa.array(signed(left)), pa.array(signed(right))], names=names)

    return map_arrow(joined, run, CHUNKS)


def later_windows(chunks: DataFrame) -> DataFrame:
    """(doc_id, start, n) of windows that are not the first of their core and bytes; chunks of negative n are known to repeat.

    Streams partitions sorted by core and place; holds the first windows of one core.
    """

    def run(batches):
        kept = [np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)]
        for batch in batches:
            if not batch.num_rows:
                continue
            bucket, doc, start, n, j, left, right = (batch.column(k).to_numpy() for k in range(7))
            start, n, j = (x.astype(np.int64) for x in (start, n, j))
            sure = n < 0
            gone = [(doc[sure], start[sure], -n[sure])]
            # a core of one row holds no repeat, unless it is the first or last one here
            alone = np.ones(len(bucket), dtype=bool)
            alone[1:] &= bucket[1:] != bucket[:-1]
            alone[:-1] &= bucket[1:] != bucket[:-1]
            alone[[0, -1]] = False
            use = ~sure & ~alone
            bucket, doc, start, n, j, left, right = (x[use] for x in (bucket, doc, start, n, j, left, right))
            k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            key = window_keys(np.repeat(left.view(np.uint64), n), np.repeat(right.view(np.uint64), n), np.repeat(j, n) - k)
            cols = [np.concatenate(x) for x in zip(kept, (np.repeat(bucket, n), key, np.repeat(doc, n), np.repeat(start, n) + k), strict=True)]
            if len(cols[0]):
                order = np.lexsort((cols[1], cols[0]))  # stable, so places stay in order
                cols = [x[order] for x in cols]
                first, again = met(cols[:2], cols[2], cols[3])
                gone.append((cols[2][again], cols[3][again], np.ones(int(again.sum()), np.int64)))
                last = first & (cols[0] == cols[0].max())
                kept = [x[last] for x in cols]
            doc, start, n = spans(*(np.concatenate(x) for x in zip(*gone, strict=True)))
            yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(start.astype(np.int32)), pa.array(n.astype(np.int32))], names=["doc_id", "start", "n"])

    deal = F.when(F.col("n") < 0, F.xxhash64("doc_id", "start")).otherwise(F.col("bucket"))
    columns = ["bucket", "doc_id", "start", "n", "j", "around_left", "around_right"]
    return map_arrow(chunks.repartition(deal).sortWithinPartitions("bucket", "doc_id", "start").select(columns), run, "doc_id long, start int, n int")


def remove_repeats(docs: DataFrame, window: int = WINDOW, keep_text: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row of docs (doc_id, text), and kept (bytes) if keep_text.

    Texts are UTF-8 bytes, null counts as empty; matches never cross texts and
    are judged on the input. Texts shorter than the window lose nothing. Rows
    that repeat an identifier and text are one document, each given its result.
    Rows without identifier take no part and lose nothing. Other columns are not read.
    window must be a multiple of 4, and 16 at least.
    """
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    real = base.where(F.col("doc_id").isNotNull() & (F.octet_length("text") >= window))
    runs = written(shared_runs(runs_of(real, window)), "shared-runs")
    later = written(later_windows(chunks_of(runs.where(F.col("state") != REPEAT), real, window)), "later-windows")
    repeats = runs.where(F.col("state") == REPEAT).select("doc_id", "start", "n").unionByName(later)
    lists = repeats.groupBy("doc_id").agg(F.collect_list(F.struct("start", "n")).alias("r")).withColumnRenamed("doc_id", "r_id")
    joined = base.join(lists, F.col("doc_id") == F.col("r_id"), "left").select("doc_id", "text", F.col("r.start").alias("starts"), F.col("r.n").alias("ns"))
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept"] * keep_text

    def run(batches):
        for batch in slices(batches, 1):
            data, offsets = column(batch.column(1))
            size, rows = np.diff(offsets), batch.num_rows
            starts, ns = batch.column(2), batch.column(3)
            some = starts.is_valid().to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(rows), np.where(some, np.diff(starts.offsets.to_numpy()), 0))
            low = high = np.zeros(0, np.int64)
            if len(row):
                start, n = (x.flatten().to_numpy().astype(np.int64) for x in (starts, ns))
                end = np.minimum(start + n - 1 + window, size[row])
                order = np.lexsort((start, row))
                low, high = (offsets[row] + np.minimum(start, size[row]))[order], (offsets[row] + end)[order]
                row = row[order]
                reach = np.maximum.accumulate(high)
                new = np.ones(len(low), dtype=bool)
                new[1:] = (low[1:] > reach[:-1]) | (row[1:] != row[:-1])
                first = np.flatnonzero(new)
                row, low, high = row[first], low[first], np.maximum.reduceat(high, first)
                real_span = high > low
                row, low, high = row[real_span], low[real_span], high[real_span]
            n_removed = np.bincount(row, weights=high - low, minlength=rows).astype(np.int64)
            n_spans = np.bincount(row, minlength=rows)
            bounds = np.searchsorted(row, np.arange(rows + 1))
            view, kept_sha, kept = memoryview(data), [], []
            for i in range(rows):
                digest, at, left = hashlib.sha256(), int(offsets[i]), []
                for k in range(bounds[i], bounds[i + 1]):
                    digest.update(view[at : low[k]])
                    left.append(view[at : low[k]])
                    at = int(high[k])
                digest.update(view[at : offsets[i + 1]])
                left.append(view[at : offsets[i + 1]])
                kept_sha.append(digest.hexdigest())
                if keep_text:
                    kept.append(b"".join(left))
            columns = [batch.column(0), pa.array(size), pa.array(n_removed), pa.array(n_spans.astype(np.int64)), pa.array(kept_sha)] + [pa.array(kept, pa.binary())] * keep_text
            yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_text
    return map_arrow(joined, run, schema)
