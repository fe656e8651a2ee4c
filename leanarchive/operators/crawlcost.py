"""Crawl cost: throughput, latency of techniques, servers, and cost models of alternatives."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Published reference rates.
REFERENCE_URLS, REFERENCE_MINUTES = 5000, 15
SLOW_CRAWLER = 0.8
LEAN_GAIN = 1.39
CAPTURE_MEDIAN, CAPTURE_TAIL = 2.0, 6.0
CONCOLIC_MINUTES = 20.0
TARGET_PAGES_PER_SECOND = 5000.0


def reference(kind: str = "fast") -> float:
    """Pages a second of one server with an open-source crawler."""
    return REFERENCE_URLS / (REFERENCE_MINUTES * 60) * (SLOW_CRAWLER if kind == "slow" else 1.0)


def servers(rate: float, target: float = TARGET_PAGES_PER_SECOND) -> int:
    """Servers that reach the target rate."""
    return math.ceil(round(target / rate, 9))


#: Speed of each crawler by that of the fast one.
GAINS = {"fast": 1.0, "slow": SLOW_CRAWLER, "lean": LEAN_GAIN}


def measured(seconds_per_load: Column, cores: int = 32) -> Column:
    """Pages a second of one server whose cores load pages one after another."""
    return F.lit(cores) / F.round(seconds_per_load, 6)


def servers_for(rate: Column, target: float = TARGET_PAGES_PER_SECOND) -> Column:
    """servers of columns."""
    return F.ceil(F.round(F.lit(target) / rate, 9)).cast("int")


def thin_client(views_per_second: float, seconds_per_load: float, cores: int = 32) -> int:
    """Servers that an archive needs to run its users' page loads for them."""
    return math.ceil(round(views_per_second * seconds_per_load / cores, 9))


def thin_clients(views_per_second: Column, seconds_per_load: Column, cores: int = 32) -> Column:
    """thin_client of columns."""
    return F.ceil(F.round(views_per_second * seconds_per_load / cores, 9)).cast("int")


def throughput(events: DataFrame, window: str = "1 day") -> DataFrame:
    """(start, pages, per_second) of tumbling windows of event time."""
    seconds = F.unix_timestamp("w.end") - F.unix_timestamp("w.start")
    return events.groupBy(F.window("ts", window).alias("w")).agg(F.count("*").alias("pages")).select(F.col("w.start").alias("start"), "pages", F.round(F.col("pages") / seconds, 9).alias("per_second"))


def breakdown(latency: DataFrame) -> DataFrame:
    """(technique, n, p10, p50, p90) of latencies (technique, ms)."""
    return latency.groupBy("technique").agg(F.count("*").alias("n"), *[F.round(F.percentile("ms", p), 6).alias(f"p{round(100 * p)}") for p in (0.1, 0.5, 0.9)])


def inflation(pairs: DataFrame) -> DataFrame:
    """(p50, p99) of with / without latencies."""
    return pairs.select(F.try_divide("with", "without").alias("x")).agg(F.round(F.percentile("x", 0.5), 6).alias("p50"), F.round(F.percentile("x", 0.99), 6).alias("p99"))
