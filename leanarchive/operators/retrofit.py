"""Lean methods on pages that are already archived: drop filtered scripts and pin clients; nothing is pruned inside files."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.functions.pagehtml import inject_head
from leanarchive.operators import filterlist


def drop_filtered(stored: DataFrame, rules: list[filterlist.Rule], scope: str = "third_party_js") -> DataFrame:
    """Stored files (url, hash, ext, third_party, ...) without those the rules would not have fetched."""
    return filterlist.apply(stored, rules, scope, mode="drop")


def pin_pages(pages: DataFrame, script: str, html: str = "html") -> DataFrame:
    """Pages whose markup starts by enforcing the crawler's client characteristics."""
    return pages.withColumn(html, inject_head(F.col(html), script))
