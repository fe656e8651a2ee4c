"""Exact top-k inner products.

Candidates are dealt by hash to shards, queries to groups of blocks. A unit of
work is a shard and a group: the shard is prepared once, then blocks of queries
stream past it. Inside, candidates come in the order of descending length. An
SVD rotation moves most of the inner product into the first coordinates. Sums
over a few coordinates, then over more, are completed by the product of the
lengths of the rest (Cauchy-Schwarz); a pair that can't reach the query's k-th
score is dropped at each step, and only what survives the last one gets its
exact integer score. A query is done with a shard when its length times the next
candidate's can't reach its k-th score. Bounds carry a margin for rounding and
never drop ties. Scores of a few of the longest vectors, which all units know,
give each query a first bound on its k-th score.

The rotation is fitted on at most about `sample` vectors; any rotation gives
the same results, only the pruning changes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.llm.tables import map_arrow

CHUNK = 512
#: Sixteenths of the coordinates after which pairs are held against the bound.
STEPS = (4, 8, 12, 14, 15)


def quantised(vector: Column, scale: float = 64.0) -> Column:
    """floor(scale * x) of each component as double; null where the vector is null or a component isn't finite."""
    whole = F.transform(vector, lambda x: F.floor(x.cast("double") * scale).cast("double"))
    fit = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.when(vector.isNotNull() & fit, whole)


class Shard:
    """Candidates by descending length, rotated, with the lengths of what follows each step's coordinates."""

    def __init__(self, ids: np.ndarray, m: np.ndarray, rotation: np.ndarray | None):
        length = np.sqrt((m * m).sum(axis=1))
        order = np.lexsort((ids, -length))
        self.m, self.ids, self.length = m[order], ids[order], length[order]
        d = m.shape[1]
        self.rotation = rotation if rotation is not None else np.eye(d)
        self.steps = sorted({max(1, d * s // 16) for s in STEPS} - {d}) if d > 1 else []
        self.rotated, self.rest = self.turned(self.m)

    def turned(self, m: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        r = m @ self.rotation
        return r, [np.sqrt((r[:, h:] ** 2).sum(axis=1)) for h in self.steps]


def merged(top, ids: np.ndarray, scores: np.ndarray, k: int):
    """The best k of two lists of (identifiers, scores), ties to the smaller identifier."""
    ids, scores = np.concatenate([top[0], ids]), np.concatenate([top[1], np.rint(scores).astype(np.int64)])
    first = np.lexsort((ids, -scores))[:k]
    return ids[first], scores[first]


def first_floor(q_ids: np.ndarray, q: np.ndarray, k: int, seeds: tuple[np.ndarray, np.ndarray] | None) -> np.ndarray:
    """A score that each query's k-th is not below: its k-th among the seeds (identifiers, matrix)."""
    floor = np.full(len(q), -np.inf)
    if seeds is not None and len(seeds[0]) > k and len(q):
        scores = np.where(seeds[0][None, :] == q_ids[:, None], -np.inf, q @ seeds[1].T)
        floor = np.rint(np.partition(scores, len(seeds[0]) - k, axis=1)[:, len(seeds[0]) - k])
    return floor


def best_of_unit(shard: Shard, q_ids: np.ndarray, q: np.ndarray, k: int, floor: np.ndarray, tally: list[int] | None = None):
    """(query number, candidate id, score) of each query's best k at least as good as its floor; a query's own identifier is left out.

    tally gets the numbers of pairs and of those scored in full.
    """
    n, full = len(shard.ids), 0
    q_length, (qr, q_rest) = np.sqrt((q * q).sum(axis=1)), shard.turned(q)
    floor, top = floor.copy(), [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(q)
    for a in range(0, n, CHUNK):
        b = min(n, a + CHUNK)
        slack = 1e-6 * (1 + q_length * shard.length[a])
        live = np.flatnonzero(q_length * shard.length[a] + slack >= floor)
        if not len(live):
            break
        keep, partial, done = np.ones((len(live), b - a), dtype=bool), np.zeros((len(live), b - a)), 0
        for h, c_rest, own_rest in zip(shard.steps, shard.rest, q_rest, strict=True):
            if np.isinf(floor[live]).all():
                break
            partial += qr[live, done:h] @ shard.rotated[a:b, done:h].T
            done = h
            keep = partial + own_rest[live, None] * c_rest[None, a:b] >= (floor - slack)[live, None]
            some = keep.any(axis=1)
            if not some.all():
                live, keep, partial = live[some], keep[some], partial[some]
            if not len(live) or keep.mean() < 0.02:
                break
        full += int(keep.sum())
        i, j = np.nonzero(keep)
        score = np.empty(len(i))
        if keep.size and keep.mean() > 0.2:
            score = (q[live] @ shard.m[a:b].T)[i, j]
        else:
            for s in range(0, len(i), 1 << 16):
                at = slice(s, s + (1 << 16))
                score[at] = np.einsum("ij,ij->i", q[live[i[at]]], shard.m[a + j[at]])
        good = (score >= floor[live[i]]) & (shard.ids[a + j] != q_ids[live[i]])
        i, j, score = i[good], j[good], score[good]
        edge = np.flatnonzero(np.concatenate((np.diff(i, prepend=-1) != 0, [True]))) if len(i) else []
        for s, e in zip(edge[:-1], edge[1:], strict=True):
            no = int(live[i[s]])
            top[no] = merged(top[no], shard.ids[a + j[s:e]], score[s:e], k)
            if len(top[no][0]) == k:
                floor[no] = max(floor[no], top[no][1][-1])
    if tally is not None:
        tally[0] += n * len(q)
        tally[1] += full
    numbers = np.repeat(np.arange(len(q)), [len(t[0]) for t in top])
    return (numbers, *(np.concatenate([t[x] for t in top]) if top else np.zeros(0, np.int64) for x in (0, 1)))


def rotations(vectors: DataFrame, total: int, sample: int) -> dict[int, np.ndarray]:
    """SVD rotation of each dimension that a bounded sample of the vectors holds."""
    share = min(1.0, sample / max(1, total))
    rows = vectors.where(F.pmod(F.xxhash64("vec_id", F.lit(9)), F.lit(1_000_003)) < int(share * 1_000_003) + 1).limit(2 * sample).select("v").collect()
    by: dict[int, list] = {}
    for r in rows:
        by.setdefault(len(r["v"]), []).append(r["v"])
    return {d: np.linalg.svd(np.array(x, dtype=np.float64).T @ np.array(x, dtype=np.float64))[0] for d, x in by.items() if d}


def packed(rows: DataFrame, number: str) -> DataFrame:
    """One row per (dim, number): identifiers and the matrix as bytes, int32 where they fit."""

    def run(tab):
        d, no = tab["dim"][0].as_py(), tab[number][0].as_py()
        flat = tab["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        kind = np.int32 if not len(flat) or np.abs(flat).max() < 2**31 else np.float64
        ids = tab["vec_id"].combine_chunks().to_numpy()
        return pa.table({"dim": pa.array([d], pa.int32()), number: pa.array([no], pa.int32()), "ids": pa.array([ids.astype(np.int64).tobytes()], pa.binary()), "m": pa.array([flat.astype(kind).tobytes()], pa.binary()), "wide": pa.array([kind is np.float64])})

    return rows.groupBy("dim", number).applyInArrow(run, f"dim int, {number} int, ids binary, m binary, wide boolean")


def longest(vectors: DataFrame, n: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """(identifiers, matrix) of the n longest vectors, by dimension; repeated identifiers count once."""
    square = F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)
    rows = vectors.select("vec_id", "v").orderBy(square.desc(), "vec_id").limit(n).collect()
    by: dict[int, dict] = {}
    for r in rows:
        by.setdefault(len(r["v"]), {}).setdefault(r["vec_id"], r["v"])
    return {d: (np.array(list(x), dtype=np.int64), np.array(list(x.values()), dtype=np.float64).reshape(len(x), d)) for d, x in by.items()}


def matrix(row: dict) -> tuple[np.ndarray, np.ndarray]:
    ids = np.frombuffer(row["ids"], np.int64)
    return ids, np.frombuffer(row["m"], np.float64 if row["wide"] else np.int32).astype(np.float64).reshape(len(ids), row["dim"])


def top_k(vectors: DataFrame, k: int = 20, every: int = 20, scale: float = 64.0, query_rows: int = 1024, shard_rows: int = 65_536, group_blocks: int = 64, sample: int = 10_000, seeds: int = 256) -> DataFrame:
    """(query_id, rank from 1, vec_id, score) of rows whose vec_id is divisible by `every`, ties to the smaller vec_id.

    vectors: vec_id, embedding. Rows with a null identifier, a null vector, or
    a null or non-finite component take no part. Vectors of different lengths
    are never compared. Repeated rows: all rows of an identifier are its own,
    so none is its candidate; every repeated query row is answered. Scores are
    exact while they stay below 2 ** 53. Other columns are not read; an empty
    table gives an empty result.

    A shard holds about `shard_rows` candidates (fewer where that leaves cores
    without a shard), a group `group_blocks` blocks of `query_rows` queries; a
    shard is shipped once for each group and a block once for each shard.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), quantised(F.col("embedding"), scale).alias("v")).where(F.col("v").isNotNull() & F.col("vec_id").isNotNull()).withColumn("dim", F.size("v"))
    n, n_queries = rows.agg(F.count("*"), F.count_if(F.pmod("vec_id", F.lit(every)) == 0)).first()
    cores = vectors.sparkSession.sparkContext.defaultParallelism
    shards, blocks = max(1, -(-n // shard_rows), min(cores, -(-n // 4096))), max(1, -(-n_queries // query_rows))
    groups = -(-blocks // group_blocks)
    turns, known = rotations(rows, n, sample), longest(rows, seeds)
    luck = F.xxhash64("vec_id", F.lit(1))
    c = packed(rows.withColumn("shard", F.pmod(luck, F.lit(shards)).cast("int")), "shard").withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).withColumn("block", F.lit(-1))
    q = packed(rows.where(F.pmod("vec_id", F.lit(every)) == 0).withColumn("block", F.pmod(luck, F.lit(blocks)).cast("int")), "block").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1)))).withColumn("group", F.floor(F.col("block") / group_blocks).cast("int"))
    columns = ["dim", "shard", "group", "block", "ids", "m", "wide"]

    def run(batches):
        unit, shard = None, None
        for batch in batches:
            for r in batch.to_pylist():
                ids, m = matrix(r)
                if r["block"] < 0:
                    unit, shard = (r["dim"], r["shard"], r["group"]), Shard(ids, m, turns.get(r["dim"]))
                elif unit == (r["dim"], r["shard"], r["group"]):
                    no, found, scores = best_of_unit(shard, ids, m, k, first_floor(ids, m, k, known.get(r["dim"])))
                    key = no + (np.int64(r["block"]) << 32)
                    yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in (key, ids[no], found, scores)], names=["key", "query_id", "vec_id", "score"])

    units = c.select(columns).unionByName(q.select(columns)).repartition("dim", "shard", "group").sortWithinPartitions("dim", "shard", "group", "block")
    found = map_arrow(units, run, "key long, query_id long, vec_id long, score long")
    nth = F.row_number().over(W.partitionBy("query_id", "key").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", nth).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
