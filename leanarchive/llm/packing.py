"""Conflict-constrained best-fit packing of documents into fixed-length sequences.

Documents longer than a bin give full pieces, which are bins of their own, and
one rest. Rests are packed largest first: among open bins, kept in the order
of what room they have left, the search starts at the first with enough room
and goes to successors until one holds neither the document's duplicate
cluster nor as many documents of its source as allowed. That bin is the
tightest compatible one. Bins carry bitmaps of sources (one plane for each
document allowed) and of duplicate clusters.

Documents are dealt to shards by a hash of their identifier and text, so no
source, cluster or size decides a shard; each task packs one shard at a time
in memory bounded by `per_shard` documents.
"""

from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.llm.tables import n_words

SCHEMA = "doc_id long, piece int, start long, n_words long, bin_id long, bin_offset long, bin_words long"


class Bins:
    """Open bins of one shard in the order of (room left, number)."""

    def __init__(self, capacity: int, n_sources: int, n_clusters: int, planes: int, most: int):
        self.capacity, self.planes = capacity, planes
        self.keys: list[int] = []
        self.sources = np.zeros((planes, most, n_sources // 64 + 1), dtype=np.uint64)
        self.clusters = np.zeros((most, n_clusters // 64 + 1), dtype=np.uint64)
        self.used: list[int] = []
        self.most = most

    def place(self, size: int, source: int, cluster: int) -> tuple[int, int]:
        """(bin, offset in it) for a document; opens a bin if none is compatible."""
        at = bisect.bisect_left(self.keys, size * self.most)
        word, bit = source // 64, np.uint64(1 << (source % 64))
        step = 64
        while at < len(self.keys):
            some = np.array(self.keys[at : at + step], dtype=np.int64) % self.most
            clash = (self.sources[self.planes - 1, some, word] & bit) != 0
            if cluster >= 0:
                clash |= (self.clusters[some, cluster // 64] & np.uint64(1 << (cluster % 64))) != 0
            free = np.flatnonzero(~clash)
            if len(free):
                at += int(free[0])
                break
            at, step = at + step, step * 2
        if at < len(self.keys):
            room, b = divmod(self.keys.pop(at), self.most)
        else:
            room, b = self.capacity, len(self.used)
            self.used.append(0)
        offset = self.used[b]
        self.used[b] += size
        for plane in range(self.planes):
            if not self.sources[plane, b, word] & bit:
                self.sources[plane, b, word] |= bit
                break
        if cluster >= 0:
            self.clusters[b, cluster // 64] |= np.uint64(1 << (cluster % 64))
        if room > size:
            bisect.insort(self.keys, (room - size) * self.most + b)
        return b, offset


def pack_shard(ids, sizes, sources, clusters, capacity: int, per_source: int) -> list[tuple[int, int, int, int, int, int, int]]:
    """(row, piece, start, words, bin, offset, words in the bin) of every piece of one shard's documents; bins count from 0."""
    _, source_no = np.unique(sources, return_inverse=True)
    values, cluster_no, members = np.unique(clusters, return_inverse=True, return_counts=True)
    repeated = np.full(len(values), -1, dtype=np.int64)
    repeated[members > 1] = np.arange(int((members > 1).sum()))
    rest = np.asarray(sizes) % capacity
    order = np.lexsort((clusters, ids, -rest))
    bins = Bins(capacity, int(source_no.max(initial=0)) + 1, int((members > 1).sum()), per_source, len(sizes) + 1)
    out = []
    for i in order[rest[order] > 0].tolist():
        b, offset = bins.place(int(rest[i]), int(source_no[i]), int(repeated[cluster_no[i]]))
        out.append((i, int(sizes[i]) // capacity, int(sizes[i] - rest[i]), int(rest[i]), b, offset))
    number = len(bins.used)
    full = []
    for i in np.flatnonzero(np.asarray(sizes) >= capacity).tolist():
        for piece in range(int(sizes[i]) // capacity):
            full.append((i, piece, piece * capacity, capacity, number, 0, capacity))
            number += 1
    return [(*x, bins.used[x[4]]) for x in out] + full


def pack(docs: DataFrame, capacity: int = 2048, per_source: int = 4, per_shard: int = 8_192) -> DataFrame:
    """One row per piece: doc_id, piece (from 0), start and n_words (in words of the text), bin_id, bin_offset, bin_words (filled in all).

    A bin holds at most one document of a duplicate cluster (equal texts) and
    `per_source` of a source; null sources are one source. Documents without
    words (null, empty or blank) give no row. Rows that repeat an identifier
    are packed each, and as equal texts never share a bin; rows without one keep
    a null doc_id. Other columns of docs are not read, whatever their names. An
    empty table gives an empty result. Equal rests are packed by identifier, then
    by text. bin_id is the shard
    times 2 ** 32 plus the number in it; every bin is within capacity.
    """
    items = docs.select("doc_id", n_words(F.col("text")).alias("size"), F.xxhash64(F.coalesce("source", F.lit("\0"))).alias("src"), F.xxhash64("text").alias("cluster")).where("size > 0")
    n = docs.count()
    shards = max(1, -(-n // per_shard))
    dealt = items.withColumn("shard", F.pmod(F.xxhash64("doc_id", "cluster", F.lit(3)), F.lit(shards)).cast("int"))

    def run(key, tab):
        shard = key[0].as_py()
        ids = tab["doc_id"].fill_null(-1).to_numpy()
        rows = pack_shard(ids, tab["size"].to_numpy(), tab["src"].to_numpy(), tab["cluster"].to_numpy(), capacity, per_source)
        a = np.array(rows, dtype=np.int64).reshape(-1, 7)
        names = ["doc_id", "piece", "start", "n_words", "bin_id", "bin_offset", "bin_words"]
        cols = [tab["doc_id"].combine_chunks().take(pa.array(a[:, 0])), pa.array(a[:, 1].astype(np.int32)), *(pa.array(a[:, k]) for k in (2, 3)), pa.array((shard << 32) + a[:, 4]), *(pa.array(a[:, k]) for k in (5, 6))]
        return pa.Table.from_arrays(cols, names=names)

    return dealt.groupBy("shard").applyInArrow(run, SCHEMA)
