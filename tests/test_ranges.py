"""Ranges and the partition store against byte sets and the sequential procedure."""

import datetime
import random

import pytest
from reference import covered_bytes, runs, sequential_store

from leanarchive.operators import partition_store, ranges, store
from leanarchive.streaming.streams import merged, missing_parts

DAY = datetime.datetime(2020, 1, 1)
SCHEMA = "url string, hash string, start long, end long, crawl_ts timestamp_ntz, snap long"


def sample(seed, files=4, n=60):
    r = random.Random(seed)
    out = []
    for _ in range(n):
        s = r.randrange(-3, 60)
        out.append((f"u{r.randrange(files)}", "h", s, s + r.randrange(-2, 25), DAY + datetime.timedelta(days=r.randrange(4)), r.randrange(6)))
    return out + out[:5]


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def stored(df):
    return sorted((r["url"], r["hash"], r["start"], r["end"], r["snap"]) for r in df.collect())


@pytest.mark.parametrize("seed", range(3))
def test_union_and_subtract(spark, seed):
    a, b = sample(seed), sample(seed + 100)
    want_u, want_d = [], []
    for url in sorted({r[0] for r in a}):
        x, y = (covered_bytes([(r[2], r[3]) for r in rows if r[0] == url]) for rows in (a, b))
        want_u += [(url, s, e) for s, e in runs(x)]
        want_d += [(url, s, e) for s, e in runs(x - y)]
    get = lambda df: sorted((r["url"], r["start"], r["end"]) for r in df.collect())
    assert get(ranges.union(frame(spark, a))) == want_u == get(ranges.union_salted(frame(spark, a), salts=3))
    assert get(ranges.subtract(frame(spark, a), frame(spark, b))) == want_d
    covered = {r["url"]: r["is_covered"] for r in ranges.covered(frame(spark, a), frame(spark, b)).collect()}
    assert covered == {u: not any(d[0] == u for d in want_d) for u in covered}


@pytest.mark.parametrize("seed", range(3))
def test_store_equals_sequential_procedure(spark, seed):
    rows = sample(seed)
    assert stored(partition_store.build(frame(spark, rows))) == sorted(sequential_store(rows))


def test_blocks_change_nothing(spark):
    rows = sample(21)
    assert stored(partition_store.build(frame(spark, rows), block=7)) == sorted(sequential_store(rows))


def test_sweep_of_one_block_is_not_quadratic():
    """Four times as many ranges over one block take nowhere near sixteen times as long, and give what painting in order gives."""
    import time

    def ranges_of(n):
        r = random.Random(n)
        rows = [(s, s + r.randrange(1, 400), (DAY, r.randrange(10**6))) for s in (r.randrange(65_000) for _ in range(n))]
        return [("f", *x) for x in sorted(rows)]

    def timed(n):
        rows = ranges_of(n)
        began = time.perf_counter()
        out = list(partition_store.sweep(rows))
        return time.perf_counter() - began, rows, out

    few, rows, out = timed(4000)
    many = timed(16_000)[0]
    assert many < 10 * max(few, 0.01)
    owner = {}
    for _, s, e, o in sorted(rows, key=lambda x: x[3], reverse=True):
        for at in range(s, e):
            owner[at] = o
    got = {at: o for _, s, e, o in out for at in range(s, e)}
    assert got == owner and all(a[2] < b[1] or a[3] != b[3] for a, b in zip(out, out[1:]))


def test_append_equals_building_at_once(spark):
    rows = sorted(sample(7, n=80), key=lambda r: (r[4], r[5]))
    cut = DAY + datetime.timedelta(days=2)
    first, later = [r for r in rows if r[4] < cut], [r for r in rows if r[4] >= cut]
    base = partition_store.build(frame(spark, first))
    more = partition_store.append(base, frame(spark, later))
    assert sorted(stored(base) + stored(more)) == sorted(sequential_store(rows))
    assert partition_store.append(base.unionByName(more), frame(spark, later)).count() == 0
    nothing = base.limit(0)
    assert stored(partition_store.append(nothing, frame(spark, first))) == stored(base)
    numbers = [(r["url"], r["record_no"]) for r in base.unionByName(more).collect()]
    assert len(set(numbers)) == len(numbers)


def test_order_changes_owners_only(spark):
    rows = sample(11)
    back = [(*r[:4], DAY - (r[4] - DAY), -r[5]) for r in rows]
    bytes_of = lambda x: {(u, b) for u, _, s, e, _ in x for b in range(s, e)}
    a, b = stored(partition_store.build(frame(spark, rows))), stored(partition_store.build(frame(spark, back)))
    assert bytes_of(a) == bytes_of(b)
    assert sum(e - s for _, _, s, e, _ in a) == len(bytes_of(a))


def test_policies_nest(spark):
    rows = [("u", "h", 10, 20, DAY, 1, 100, "load", False), ("u", "h", 30, 40, DAY, 1, 100, "handler", True), ("u", "h", 50, 60, DAY, 1, 100, "handler", False)]
    e = spark.createDataFrame(rows, SCHEMA + ", len long, phase string, registered boolean")
    size = {p: sum(r["end"] - r["start"] for r in ranges.union(store.retained(e, p)).collect()) for p in store.POLICIES}
    assert size == {"all": 100, "load_only": 10, "load_plus_handlers": 30, "registered_only": 10}


def test_assembly_of_stored_bytes(spark):
    content = spark.createDataFrame([("u", "h", bytearray(b"0123456789"))], "url string, hash string, content binary")
    parts = spark.createDataFrame([("u", "h", 6, 8), ("u", "h", 1, 3)], "url string, hash string, start long, end long")
    assert bytes(store.assemble(parts, content).first()["body"]) == b"1267"
    assert bytes(store.assemble(parts, content, "blank").first()["body"]) == b" 12   67"


def test_packing_has_no_gaps(spark):
    packed = store.pack_records(partition_store.build(frame(spark, sample(5)))).collect()
    by = {}
    for r in packed:
        by.setdefault(r["container"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length


def test_serving_times(spark):
    known = spark.createDataFrame([("u", DAY, "a"), ("u", DAY + datetime.timedelta(days=4), "b"), ("u", DAY, "A")], "url string, crawl_ts timestamp_ntz, hash string")
    packed = spark.createDataFrame([("u", h, 0, 5, f"c-{h}", 0) for h in "ab"], "url string, hash string, start long, end long, container string, offset long")
    ask = spark.createDataFrame([("u", DAY - datetime.timedelta(days=1)), ("u", DAY), ("u", DAY + datetime.timedelta(days=1)), ("u", DAY + datetime.timedelta(days=3)), ("v", DAY)], "url string, ts timestamp_ntz")
    got = {k: {(r["url"], (r["ts"] - DAY).days): r["hash"] for r in store.serve(packed, known, ask, k).collect()} for k in ("exact", "backward", "nearest")}
    assert got["exact"] == {("u", -1): None, ("u", 0): "a", ("u", 1): None, ("u", 3): None, ("v", 0): None}
    assert got["backward"] == {("u", -1): None, ("u", 0): "a", ("u", 1): "a", ("u", 3): "a", ("v", 0): None}
    assert got["nearest"] == {("u", -1): "a", ("u", 0): "a", ("u", 1): "a", ("u", 3): "b", ("v", 0): None}


def test_streaming_parts():
    assert missing_parts([(2, 4), (6, 8)], 0, 10) == [(0, 2), (4, 6), (8, 10)]
    assert missing_parts([(0, 10)], 3, 5) == [] and missing_parts([], 1, 1) == []
    assert merged([(5, 6), (1, 3), (3, 4)]) == [(1, 4), (5, 6)]
