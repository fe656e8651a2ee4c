"""Unions, differences and coverage of half-open byte ranges."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

KEYS = ("url", "hash")


def clean(df: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Distinct non-empty ranges with negative starts clipped. Distinct comes first: equal ranges would tie in window orders."""
    return df.select(*keys, F.greatest("start", F.lit(0).cast("long")).alias("start"), "end").where("start < end").distinct()


def union(df: DataFrame, keys: Sequence[str] = KEYS, merge_touching: bool = True) -> DataFrame:
    """(keys, start, end) of the maximal disjoint ranges that cover the input."""
    order = W.partitionBy(*keys).orderBy("start", "end")
    reach = F.max("end").over(order.rowsBetween(W.unboundedPreceding, -1))
    gap = F.col("start") > F.col("reach") if merge_touching else F.col("start") >= F.col("reach")
    islands = clean(df, keys).withColumn("reach", reach).withColumn("island", F.count_if(F.col("reach").isNull() | gap).over(order.rowsBetween(W.unboundedPreceding, 0)))
    return islands.groupBy(*keys, "island").agg(F.min("start").alias("start"), F.max("end").alias("end")).drop("island")


def union_salted(df: DataFrame, keys: Sequence[str] = KEYS, salts: int = 32) -> DataFrame:
    """The same for files with very many ranges: a union per salt, then the union of those."""
    salted = df.withColumn("salt", F.pmod(F.xxhash64("start", "end"), F.lit(salts)))
    return union(union(salted, [*keys, "salt"]), keys)


def subtract(needed: DataFrame, stored: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, start, end): maximal disjoint ranges that are needed and not stored, by a sweep over both unions' ends."""

    def ends(df: DataFrame, kind: str) -> DataFrame:
        u = union(df, keys)
        points = F.array(F.struct(F.col("start").alias("at"), F.lit(1).alias("step")), F.struct(F.col("end").alias("at"), F.lit(-1).alias("step")))
        return u.select(*keys, F.explode(points).alias("p")).select(*keys, "p.at", *[(F.col("p.step") if k == kind else F.lit(0)).alias(k) for k in ("n", "s")])

    steps = ends(needed, "n").unionByName(ends(stored, "s")).groupBy(*keys, "at").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    order = W.partitionBy(*keys).orderBy("at")
    swept = steps.select(*keys, F.col("at").alias("start"), F.lead("at").over(order).alias("end"), F.sum("n").over(order).alias("n"), F.sum("s").over(order).alias("s"))
    return union(swept.where("n > 0 and s = 0"), keys)


def covered(needed: DataFrame, stored: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, missing, is_covered): whether what each file needs is stored."""
    gaps = subtract(needed, stored, keys).groupBy(*keys).agg(F.sum(F.col("end") - F.col("start")).alias("missing"))
    return needed.select(*keys).distinct().join(gaps, list(keys), "left").select(*keys, F.coalesce("missing", F.lit(0).cast("long")).alias("missing"), F.col("missing").isNull().alias("is_covered"))
