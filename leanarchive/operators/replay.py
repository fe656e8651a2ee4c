"""Pinned client environments, recorded schedules, and fidelity of replays."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.operators.metrics import ratio

CLIENT_APIS = ("agent", "width", "os")
FREE_APIS = ("date", "random", "performance")


def pin(calls: DataFrame) -> DataFrame:
    """(snap, env): the values of client APIs at crawl as a map."""
    return calls.where(F.col("api").isin(*CLIENT_APIS)).groupBy("snap").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("api", "crawl_value")))).alias("env"))


def resolve(calls: DataFrame, env: DataFrame, policy: str = "pin_client") -> DataFrame:
    """calls (snap, api, live_value) with value and unpinned.

    none: live values; pin_client: every call of a client API gets its crawl
    value; pin_all: every API the crawl recorded. APIs the crawl didn't see keep
    their live value and are flagged.
    """
    joined = calls.join(env, "snap", "left")
    known = F.try_element_at("env", F.col("api"))
    wanted = {"none": F.lit(False), "pin_client": F.col("api").isin(*CLIENT_APIS), "pin_all": F.lit(True)}[policy]
    return joined.select(*calls.columns, F.when(wanted, F.coalesce(known, "live_value")).otherwise(F.col("live_value")).alias("value"), (wanted & known.isNull()).alias("unpinned"))


def record_schedule(steps: DataFrame) -> DataFrame:
    """(load, schedule): the order in which code ran, as a list of (pos, origin)."""
    return steps.groupBy("load").agg(F.array_sort(F.collect_list(F.struct("pos", "origin"))).alias("schedule"))


def replay_schedule(ready: DataFrame, recorded: DataFrame) -> DataFrame:
    """(load, nth, pos, origin): what became ready in any order (load, pos, origin), run in the recorded order."""
    slots = recorded.select("load", F.posexplode("schedule").alias("nth", "s")).select("load", "nth", F.col("s.pos").alias("pos"), F.col("s.origin").alias("origin"))
    return ready.select("load", "pos", "origin").join(slots, ["load", "pos", "origin"]).select("load", "nth", "pos", "origin")


def visual(shots: DataFrame) -> DataFrame:
    """shots with same: whether all pixels are equal; different lengths differ, two missing shots are equal."""
    equal = F.when(F.col("crawl").isNull() | F.col("replay").isNull(), F.col("crawl").isNull() & F.col("replay").isNull()).otherwise((F.size("crawl") == F.size("replay")) & ~F.exists(F.zip_with("crawl", "replay", lambda a, b: ~a.eqNullSafe(b)), lambda x: x))
    return shots.withColumn("same", equal)


def handler_state(a: DataFrame, b: DataFrame) -> DataFrame:
    """(page, differing): handler accesses (page, handler, key, value) that differ between two loads, of pages with any."""
    keys = ["page", "handler", "key"]
    both = a.groupBy(*keys).agg(F.max("value").alias("x")).join(b.groupBy(*keys).agg(F.max("value").alias("y")), keys, "full_outer")
    return both.where(~F.col("x").eqNullSafe(F.col("y"))).groupBy("page").agg(F.count("*").alias("differing"))


def mean_runs(errors: DataFrame) -> DataFrame:
    """(page, runs, mean_run): runs of consecutive snapshots with the same error count; missing days don't break a run."""
    order = W.partitionBy("page").orderBy("day")
    fresh = F.lag("errors").over(order).isNull() | (F.lag("errors").over(order) != F.col("errors"))
    return errors.withColumn("fresh", fresh).groupBy("page").agg(F.count_if("fresh").alias("runs"), F.count("*").alias("n")).select("page", "runs", ratio(F.col("n"), F.col("runs")).alias("mean_run"))


def sampling_rate(runs: DataFrame) -> DataFrame:
    """(median_run, one_in): every how many crawls everything is switched off to compare, at least 1."""
    return runs.agg(F.round(F.percentile("mean_run", 0.5), 6).alias("median_run")).withColumn("one_in", F.greatest(F.round("median_run"), F.lit(1.0)).cast("long"))


def verification_plan(snaps: DataFrame, one_in: int) -> DataFrame:
    """snaps (page, day) with nth and probe: every one_in-th crawl of a page runs with all methods off."""
    nth = F.row_number().over(W.partitionBy("page").orderBy("day"))
    return snaps.withColumn("nth", nth).withColumn("probe", F.col("nth") % one_in == 0)


def decide(errors: DataFrame, tolerance: int = 0) -> DataFrame:
    """(page, day, action, filter_enabled_after) of crawls (page, day, errors, probe).

    A probe is compared with the latest filtered crawl before it; a mismatch
    switches filtering off for the page from then on, for good.
    """
    order = W.partitionBy("page").orderBy("day")
    last = F.last(F.when(~F.col("probe"), F.col("errors")), ignorenulls=True).over(order.rowsBetween(W.unboundedPreceding, -1))
    marked = errors.withColumn("last", last).withColumn("bad", F.coalesce(F.col("probe") & (F.abs(F.col("errors") - F.col("last")) > tolerance), F.lit(False)))
    off = F.bool_or("bad").over(order.rowsBetween(W.unboundedPreceding, 0))
    action = F.when(F.col("bad"), "disable").when(F.col("probe"), "keep").otherwise("crawl")
    return marked.select("page", "day", action.alias("action"), (~off).alias("filter_enabled_after"))
