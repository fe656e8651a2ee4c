"""Cost and accuracy measures of stores, indices and filters."""

from __future__ import annotations

import zlib

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.operators import filterlist, partition_store, store


def ratio(a: Column, b: Column) -> Column:
    """a / b to six digits; null where b is 0."""
    return F.round(F.try_divide(a, b), 6)


def distribution(df: DataFrame, value: str, points: tuple[float, ...] = (0.5, 0.95), exact: bool = True) -> DataFrame:
    """One row of percentiles p50, p95, ..., exact with linear interpolation or approximate."""
    f = F.percentile if exact else F.percentile_approx
    return df.agg(*[F.round(f(F.col(value).cast("double"), p), 6).alias(f"p{round(p * 100)}") for p in points])


def cdf(df: DataFrame, value: str) -> DataFrame:
    """(value, n, share): rows at or below each distinct value. The running sum is over distinct values only."""
    counts = df.groupBy(value).agg(F.count("*").alias("n"))
    whole = W.partitionBy()
    return counts.withColumn("share", ratio(F.sum("n").over(W.orderBy(value)), F.sum("n").over(whole)))


def js_share(parts: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, js_bytes, bytes, share) of rows with ext and len."""
    return parts.groupBy(*keys).agg(F.coalesce(F.sum(F.when(F.col("ext") == "js", F.col("len"))), F.lit(0).cast("long")).alias("js_bytes"), F.sum("len").alias("bytes")).withColumn("share", ratio(F.col("js_bytes"), F.col("bytes")))


def zlib_bytes(body: Column | str) -> Column:
    """Size of each text or binary body when compressed; null stays null."""

    @F.pandas_udf("long")
    def size(bodies: pd.Series) -> pd.Series:
        return bodies.map(lambda b: None if b is None else len(zlib.compress(b.encode() if isinstance(b, str) else bytes(b))))

    return size(body)


def storage(files: DataFrame) -> DataFrame:
    """(ext, files, bytes) of deduplicated files."""
    return files.groupBy("ext").agg(F.count("*").alias("files"), F.sum("len").alias("bytes"))


def flagged_files(fetches: DataFrame, lists: dict[str, list[filterlist.Rule]]) -> DataFrame:
    """Deduplicated files (url, hash, len, ext, third_party) with one flag per filter list.

    Verdicts depend on the URL alone, so files are deduplicated first, once,
    and each list is judged on what is left.
    """
    out = fetches.groupBy("url", "hash").agg(F.min("len").alias("len"), F.min("ext").alias("ext"), F.bool_or("third_party").alias("third_party"))
    for name, rules in lists.items():
        out = filterlist.apply(out, rules).withColumnRenamed("is_filtered", name).drop("rule_id", "rule_kind")
    return out


def storage_breakdown(fetches: DataFrame, exec_of=None) -> DataFrame:
    """Script bytes stored after none, curated, curated+public and +pruning, with reductions of the original and of what was left.

    exec_of: from unfiltered scripts to needed ranges; without it no pruning stage.
    """
    js = fetches.where("ext = 'js'")
    both = filterlist.variant("curated+public")
    files = flagged_files(js, {"by_curated": filterlist.variant("curated"), "by_both": both})
    zero = F.lit(0).cast("long")

    def left(keep: Column) -> Column:
        return F.coalesce(F.sum(F.when(keep, F.col("len"))), zero)

    sums = files.agg(left(F.lit(True)).alias("a"), left(~F.col("by_curated")).alias("b"), left(~F.col("by_both")).alias("c"))
    rows = sums.selectExpr("stack(3, 0, 'none', a, 1, 'curated', b, 2, 'curated+public', c) as (n, stage, bytes)")
    if exec_of is not None:
        records = partition_store.build(exec_of(filterlist.apply(js, both, mode="drop")))
        rows = rows.unionByName(records.agg(F.coalesce(F.sum(F.col("end") - F.col("start")), zero).alias("bytes")).select(F.lit(3).alias("n"), F.lit("+pruning").alias("stage"), "bytes"))
    order = W.orderBy("n")
    first, last = F.first("bytes").over(order), F.lag("bytes").over(order)
    return rows.select("stage", "bytes", F.round(1 - F.try_divide("bytes", first), 6).alias("reduction_of_original"), F.round(1 - F.try_divide(F.col("bytes"), F.coalesce(last, F.col("bytes"))), 6).alias("reduction_of_previous"))


def plateau(fetches: DataFrame, steps: int = 20) -> DataFrame:
    """(step, js_bytes, bytes, share): what is stored as snapshots accumulate in crawl order, at even steps of the crawl days.

    A file counts at its first day; only the sums of `steps` groups meet.
    """
    first = store.file_level(fetches).select("ext", "len", F.datediff("first_ts", F.lit("1995-01-01")).alias("day"))
    span = fetches.agg((F.max(F.datediff("crawl_ts", F.lit("1995-01-01"))) + 1).alias("days"))
    grouped = first.crossJoin(F.broadcast(span)).select(F.expr(f"cast(day * {steps} div days as int)").alias("step"), "ext", "len")
    per = js_share(grouped, ["step"]).select("step", "js_bytes", "bytes")
    order = W.orderBy("step").rowsBetween(W.unboundedPreceding, 0)
    return per.select("step", F.sum("js_bytes").over(order).alias("js_bytes"), F.sum("bytes").over(order).alias("bytes")).withColumn("share", ratio(F.col("js_bytes"), F.col("bytes")))


def index_size(index: DataFrame, name: str, key_bytes: Column, entry_bytes: int) -> DataFrame:
    """(index, keys, entries, bytes): key text and fixed-size entries."""
    return index.agg(F.count("*").alias("keys"), F.sum(F.size("entries")).cast("long").alias("entries"), F.sum(key_bytes + F.size("entries") * entry_bytes).cast("long").alias("bytes")).select(F.lit(name).alias("index"), "keys", "entries", "bytes")


def records_per_file(records: DataFrame) -> DataFrame:
    """(records, files): how many file versions hold so many records."""
    return records.groupBy("url", "hash").agg(F.count("*").alias("records")).groupBy("records").agg(F.count("*").alias("files"))


def site_median(ios: DataFrame, points: tuple[float, ...] = (0.5, 0.9)) -> DataFrame:
    """ios: site, snap, ios. Percentiles over the snapshots of each site, then the median site."""
    each = ios.groupBy("site").agg(*[F.percentile("ios", p).alias(f"s{round(p * 100)}") for p in points])
    return each.agg(*[F.round(F.percentile(f"s{round(p * 100)}", 0.5), 6).alias(f"p{round(p * 100)}") for p in points])


def index_io(fetches: DataFrame, packed: DataFrame, layout: str) -> DataFrame:
    """(op, p50, p90) of crawl-index writes and serving-index reads a snapshot.

    Writes: records that a snapshot is the first to store. Reads: records of
    the file versions it fetches; of a script nothing of which is needed, none.
    """
    snaps = fetches.select("site", "snap").distinct()
    writes = packed.groupBy("snap").agg(F.count("*").alias("w"))
    held = packed.groupBy("url", "hash").agg(F.count("*").alias("r"))
    reads = fetches.select("site", "snap", "url", "hash").distinct().join(held, ["url", "hash"], "left").groupBy("site", "snap").agg(F.sum(F.coalesce("r", F.lit(0))).alias("ios"))
    crawl = snaps.join(writes, "snap", "left").select("site", "snap", F.coalesce("w", F.lit(0)).alias("ios"))
    return site_median(crawl).select(F.lit(layout).alias("layout"), F.lit("crawl").alias("op"), "p50", "p90").unionByName(site_median(reads).select(F.lit(layout).alias("layout"), F.lit("serve").alias("op"), "p50", "p90"))


def extrapolate(saved: Column, total: Column, archive_pb: float = 140.0, snapshot_share: float = 0.63) -> Column:
    """Petabytes an archive of that size would save at this reduction, as decimal."""
    return (F.lit(archive_pb).cast("decimal(38,6)") * F.lit(snapshot_share).cast("decimal(38,6)")).cast("decimal(20,6)") * F.try_divide(saved, total).cast("decimal(12,6)")


def filter_quality(verdicts: DataFrame) -> DataFrame:
    """Precision and recall of `flagged` against `truth`."""
    both = F.count_if(F.col("flagged") & F.col("truth"))
    return verdicts.agg(F.count("*").alias("judged"), both.alias("hits"), F.count_if("flagged").alias("flagged"), F.count_if("truth").alias("truths")).withColumns({"precision": ratio(F.col("hits"), F.col("flagged")), "recall": ratio(F.col("hits"), F.col("truths"))})
