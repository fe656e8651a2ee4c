"""Curating a filter list: popular scripts, proposed rules, transfer to new sites."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.operators.filterlist import Rule, verdicts
from leanarchive.sources.shared import written


def popular_scripts(fetches: DataFrame, min_pages: int = 1, top_k: int | None = None) -> DataFrame:
    """(url, host, pages, sites) of third-party scripts on at least min_pages pages.

    With top_k, the most popular ones and their rank, ties by URL: only top_k
    rows are ranked, so the global order costs a bounded heap per task.
    """
    counts = fetches.where("third_party and ext = 'js'").groupBy("url", "host").agg(F.count_distinct("page").alias("pages"), F.count_distinct("site").alias("sites")).where(F.col("pages") >= min_pages)
    if top_k is None:
        return counts
    return counts.orderBy(F.desc("pages"), "url").limit(top_k).withColumn("rank", F.row_number().over(W.orderBy(F.desc("pages"), "url")))


def offers(urls: DataFrame) -> DataFrame:
    """urls (with url) with a row per rule that each URL offers: p (rank of the kind), kind, value: its host, its basename, the words of its path."""
    words = F.filter(F.array_distinct(F.split(F.regexp_extract("url", r"^[a-z]+://[^/]*/(.*)/[^/]*$", 1), "/")), lambda w: w != "")
    host, file = F.regexp_extract("url", r"^[a-z]+://([^/]*)", 1), F.regexp_extract("url", r"([^/]*)$", 1)
    each = F.concat(
        F.array(F.struct(F.lit(1).alias("p"), F.lit("domain").alias("kind"), host.alias("value")), F.struct(F.lit(2).alias("p"), F.lit("file").alias("kind"), file.alias("value"))),
        F.transform(words, lambda w: F.struct(F.lit(3).alias("p"), F.lit("token").alias("kind"), w.alias("value"))),
    )
    return urls.withColumn("o", F.explode(each)).select(*urls.columns, "o.*")


def propose_rules(popular: DataFrame, judged: DataFrame, min_precision: float = 1.0) -> DataFrame:
    """(kind, value, support, precision) of candidate rules that are precise enough.

    judged: url, nonfunctional. Every URL offers its host, its basename and its
    path words as rules; a token must hit no script judged functional. Of
    equally precise candidates for a URL, host beats file beats token.
    """
    each = offers(popular.join(judged, "url").select("url", "nonfunctional"))
    scored = each.groupBy("p", "kind", "value").agg(F.count_if("nonfunctional").alias("support"), (F.count_if("nonfunctional") / F.count("*")).alias("precision"))
    good = scored.where((F.col("precision") >= F.when(F.col("kind") == "token", 1.0).otherwise(min_precision)) & (F.col("support") > 0))
    first = W.partitionBy("url").orderBy(F.desc("precision"), "p", "value")
    needed = each.where("nonfunctional").join(good, ["p", "kind", "value"]).withColumn("nth", F.row_number().over(first)).where("nth = 1").select("kind", "value").distinct()
    return good.join(needed, ["kind", "value"]).select("kind", "value", "support", "precision")


def uncovered(rules: list[Rule], new_scripts: DataFrame, candidates: DataFrame) -> DataFrame:
    """(url, kind, value): candidate rules of each script of new sites that the rules miss. new_scripts: url, nonfunctional; candidates as of propose_rules."""
    missed = new_scripts.where("nonfunctional").join(verdicts(new_scripts, rules), "url", "left_anti").select("url").distinct()
    return offers(missed).join(candidates.select("kind", "value"), ["kind", "value"]).select("url", "kind", "value").distinct()


def rule_support(rules: list[Rule], new_scripts: DataFrame, candidates: DataFrame) -> DataFrame:
    """(kind, value, covers): how many scripts of new sites, missed by the rules, each candidate covers."""
    return uncovered(rules, new_scripts, candidates).groupBy("kind", "value").agg(F.count_distinct("url").alias("covers"))


def extra_rules_needed(rules: list[Rule], new_scripts: DataFrame, candidates: DataFrame, most: int = 256) -> DataFrame:
    """(pick, kind, value, covers): a smallest set of candidates, greedily, that covers scripts of new sites which the rules miss.

    Each pick covers most of what earlier ones left (covers: how many of
    those); ties go to hosts before files before tokens, then by value. A job a
    pick, over what is left; the driver holds the picks alone. Beyond `most`
    picks it raises. Scripts that no candidate covers are left out.
    """
    spark = new_scripts.sparkSession
    left, picks = written(uncovered(rules, new_scripts, candidates), "uncovered"), []
    order = F.when(F.col("kind") == "domain", 1).when(F.col("kind") == "file", 2).otherwise(3)
    while best := left.groupBy("kind", "value").agg(F.count("*").alias("covers")).orderBy(F.desc("covers"), order, "value").first():
        if len(picks) == most:
            raise ValueError(f"more than {most} rules are needed")
        picks.append((len(picks) + 1, best["kind"], best["value"], best["covers"]))
        done = left.where((F.col("kind") == best["kind"]) & (F.col("value") == best["value"])).select("url")
        left = written(left.join(done, "url", "left_anti"), "uncovered")
    return spark.createDataFrame(picks, "pick int, kind string, value string, covers long")
