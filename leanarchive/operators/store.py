"""File-level deduplication, retained code, record packing, indices and serving."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.operators import ranges

POLICIES = ("all", "load_only", "load_plus_handlers", "registered_only")


def file_level(fetches: DataFrame) -> DataFrame:
    """One copy of each (url, hash): len, ext, the first snapshot and its time, and how many fetches it serves."""
    key = ["url", "hash"]
    first = F.min(F.struct("crawl_ts", "snap"))
    return fetches.groupBy(*key).agg(F.min("len").alias("len"), F.min("ext").alias("ext"), first.alias("f"), F.count("*").alias("copies")).select(*key, "len", "ext", F.col("f.snap").alias("first_snap"), F.col("f.crawl_ts").alias("first_ts"), "copies")


def retained(executed: DataFrame, policy: str = "load_plus_handlers", parsed: Column | None = None) -> DataFrame:
    """Ranges of executed code that a policy keeps, as ranges to store.

    all keeps whole files; load_only what the load ran; load_plus_handlers also
    what each handler ran when fired once; registered_only just functions
    registered as handlers. Files that could not be parsed (parsed false) are
    kept whole under every policy.
    """
    phase = F.col("phase")
    keep = {"all": F.lit(True), "load_only": phase == "load", "load_plus_handlers": phase.isin("load", "handler"), "registered_only": (phase == "handler") & F.col("registered")}[policy]
    whole = F.lit(policy == "all") if parsed is None else F.lit(policy == "all") | ~parsed
    out = executed.where(keep | whole)
    return out.withColumns({"start": F.when(whole, F.lit(0).cast("long")).otherwise(F.col("start")), "end": F.when(whole, F.col("len")).otherwise(F.col("end"))})


def coverage_ratio(executed: DataFrame) -> DataFrame:
    """(url, hash, len, kept, ratio): bytes of each file version that any snapshot ran."""
    kept = ranges.union(executed).groupBy("url", "hash").agg(F.sum(F.col("end") - F.col("start")).alias("kept"))
    sizes = executed.groupBy("url", "hash").agg(F.max("len").alias("len"))
    return sizes.join(kept, ["url", "hash"], "left").select("url", "hash", "len", F.coalesce("kept", F.lit(0).cast("long")).alias("kept"), F.round(F.coalesce("kept", F.lit(0)) / F.col("len"), 6).alias("ratio"))


#: Consecutive snapshot numbers whose records are summed together before exact offsets.
SNAPS = 4096


def pack_records(records: DataFrame, buckets: int = 4) -> DataFrame:
    """records with container (crawl day and bucket of the URL), length and byte offset: gapless from 0 in each container.

    Records of a container stand in the order (crawl_ts, snap, url, hash,
    start). Offsets are sums in two levels: totals of stretches of SNAPS
    snapshots get running sums inside a container, exact sums run inside a
    stretch, so a day's records never meet in one task.
    """
    bucket = F.conv(F.substring(F.md5(F.col("url").cast("binary")), 1, 4), 16, 10).cast("int") % buckets
    named = records.withColumns({"container": F.concat_ws("-", F.date_format("crawl_ts", "yyyyMMdd"), bucket), "length": F.col("end") - F.col("start"), "stretch": F.floor(F.col("snap") / SNAPS)})
    keys = ["container", "crawl_ts", "stretch"]
    totals = named.groupBy(*keys).agg(F.sum("length").alias("bytes"))
    before = F.coalesce(F.sum("bytes").over(W.partitionBy("container").orderBy("crawl_ts", "stretch").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    inside = W.partitionBy(*keys).orderBy("snap", "url", "hash", "start").rowsBetween(W.unboundedPreceding, 0)
    summed = named.withColumn("inside", F.sum("length").over(inside))
    placed = summed.join(totals.select(*keys, before.alias("before")), keys)
    return placed.withColumn("offset", F.col("before") + F.col("inside") - F.col("length")).select(*records.columns, "container", "length", "offset")


def whole_files(files: DataFrame) -> DataFrame:
    """File-level copies as records of one range each."""
    return files.select("url", "hash", F.lit(0).cast("long").alias("start"), F.col("len").alias("end"), F.col("first_snap").alias("snap"), F.col("first_ts").alias("crawl_ts"), F.lit(1).cast("long").alias("record_no"))


def crawl_index(packed: DataFrame, layout: str = "lean") -> DataFrame:
    """incumbent: url -> list of (hash, container); lean: (url, hash) -> list of (start, end, container). Lists are sorted."""
    if layout == "incumbent":
        return packed.groupBy("url").agg(F.array_sort(F.collect_set(F.struct("hash", "container"))).alias("entries"))
    return packed.groupBy("url", "hash").agg(F.array_sort(F.collect_list(F.struct("start", "end", "container"))).alias("entries"))


def serving_index(packed: DataFrame, fetches: DataFrame, layout: str = "lean") -> DataFrame:
    """(url, crawl_ts) -> list of (container, offset) of the file version fetched then; incumbent lists have one entry.

    Where a URL had several versions at a time, the largest hash is served.
    """
    asked = fetches.groupBy("url", "crawl_ts").agg(F.max("hash").alias("hash"))
    return asked.join(packed.select("url", "hash", "container", "offset"), ["url", "hash"]).groupBy("url", "crawl_ts").agg(F.array_sort(F.collect_list(F.struct("container", "offset"))).alias("entries"))


def exploded(index: DataFrame) -> DataFrame:
    """An index with a row per entry, its position and the entry's fields."""
    keys = [c for c in index.columns if c != "entries"]
    return index.select(*keys, F.posexplode("entries").alias("pos", "e")).select(*keys, "pos", "e.*")


def as_of(versions: DataFrame, requests: DataFrame, asof: str, bucket: str = "month") -> DataFrame:
    """(url, ts, hash) of every request: the version at that time, the latest not after it, or the closest one.

    Versions and requests of a URL meet in buckets of time, so a URL that every
    page asks for is spread over tasks; each bucket knows the last version
    before it and the first one after it.
    """
    known = versions.groupBy("url", "crawl_ts").agg(F.max("hash").alias("hash"))
    if asof == "exact":
        return requests.join(known, (requests["url"] == known["url"]) & (requests["ts"] == known["crawl_ts"]), "left").select(requests["url"], "ts", "hash")
    at = F.col("at").cast("timestamp")
    kind = known.select(F.struct(F.col("crawl_ts").cast("timestamp").alias("at"), "hash")).schema[0].dataType.simpleString()
    v = known.select("url", F.lit(None).cast(dict(requests.dtypes)["ts"]).alias("ts"), F.col("crawl_ts").cast("timestamp").alias("at"), F.struct(F.col("crawl_ts").cast("timestamp").alias("at"), "hash").alias("v"))
    r = requests.select("url", "ts", F.col("ts").cast("timestamp").alias("at"), F.lit(None).cast(kind).alias("v"))
    both = v.unionByName(r).withColumn("bucket", F.date_trunc(bucket, at))
    ends = both.groupBy("url", "bucket").agg(F.max("v").alias("last"), F.min("v").alias("first"))
    by_url = W.partitionBy("url").orderBy("bucket")
    around = ends.select("url", "bucket", F.last("last", True).over(by_url.rowsBetween(W.unboundedPreceding, -1)).alias("before"), F.first("first", True).over(by_url.rowsBetween(1, W.unboundedFollowing)).alias("after"))
    inside = W.partitionBy("url", "bucket").orderBy("at", F.col("v").isNull())
    met = both.select(
        "url", "bucket", "ts", "at", "v",
        F.last("v", True).over(inside.rowsBetween(W.unboundedPreceding, 0)).alias("back"), F.first("v", True).over(inside.rowsBetween(0, W.unboundedFollowing)).alias("ahead"),
    )
    found = met.where("v is null").join(around, ["url", "bucket"])
    back, ahead = F.coalesce("back", "before"), F.coalesce("ahead", "after")
    closer = F.timestamp_diff("MICROSECOND", back["at"], F.col("at")) <= F.timestamp_diff("MICROSECOND", F.col("at"), ahead["at"])
    near = F.when(back.isNull(), ahead).when(ahead.isNull(), back).when(closer, back).otherwise(ahead)
    return found.select("url", "ts", (back if asof == "backward" else near)["hash"].alias("hash"))


def serve(packed: DataFrame, versions: DataFrame, requests: DataFrame, asof: str = "exact") -> DataFrame:
    """(url, ts, hash, start, end, container, offset): the union of stored ranges of the version that each request (url, ts) gets.

    versions: url, crawl_ts, hash of fetches. exact asks for that very time,
    backward for the latest at or before it, nearest for the closest (ties to
    the earlier). Ranges stored by later snapshots are served too. Requests
    without a version keep a row of nulls.
    """
    chosen = as_of(versions, requests, asof)
    return chosen.join(packed.select("url", "hash", "start", "end", "container", "offset"), ["url", "hash"], "left").select("url", "ts", "hash", "start", "end", "container", "offset")


def assemble(stored: DataFrame, content: DataFrame, holes: str = "omit") -> DataFrame:
    """(url, hash, body): stored ranges of each file's content (binary) in offset order; holes are left out, or blanks that keep offsets.

    stored ranges are disjoint; content: url, hash, content.
    """
    lists = stored.groupBy("url", "hash").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("r"))
    joined = content.join(lists, ["url", "hash"])
    part = "substring(content, cast(x.start + 1 as int), cast(x.end - x.start as int))"
    if holes == "omit":
        body = F.expr(f"aggregate(r, cast('' as binary), (acc, x) -> concat(acc, {part}))")
    else:
        body = F.expr(f"aggregate(r, cast('' as binary), (acc, x) -> concat(acc, cast(repeat(' ', cast(x.start - octet_length(acc) as int)) as binary), {part}))")
    return joined.select("url", "hash", body.alias("body"))
