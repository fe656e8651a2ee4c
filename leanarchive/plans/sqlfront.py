"""The engine from SQL: views of the derived tables, scalar functions and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from leanarchive.functions import jsparse, pagehtml
from leanarchive.operators import filterlist, partition_store
from leanarchive.sources import corpus

#: name: (parameters, type, expression)
FUNCTIONS = {
    "url_stripped": ("u STRING", "STRING", "regexp_replace(u, '[?#].*$', '')"),
    "url_basename": ("u STRING", "STRING", "regexp_extract(regexp_replace(u, '[?#].*$', ''), '([^/]*)$', 1)"),
    "url_host": ("u STRING", "STRING", "nullif(lower(regexp_extract(u, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:@]+)', 1)), '')"),
    "interaction_class": ("action STRING", "STRING", "CASE action WHEN 'click' THEN 'navigational' WHEN 'view' THEN 'informational' ELSE 'transactional' END"),
}


@F.udtf(returnType="name string, kind string, start int, end int")
class JsFunctions:
    """Functions and calls of a script, character positions."""

    def eval(self, src: str):
        for name, at in jsparse.calls(src or ""):
            yield name, "call", at, at + len(name)
        for f in jsparse.functions(src or "") or []:
            yield f.name, "function", f.start, f.end


@F.udtf(returnType="kind string, tag string, value string")
class HtmlResources:
    """Inline scripts and styles, links, handlers and attributes of a page."""

    def eval(self, html: str):
        yield from pagehtml.resources_of(html or "")


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views crawl_fetch, crawl_verdict, exec_range, partition_record and state_access, and the functions of this module."""
    crawl = corpus.crawl_fetch(spark, sf_dir)
    kept = filterlist.apply(crawl.where("ext = 'js'"), filterlist.variant("curated+public"), mode="drop")
    needed = corpus.exec_ranges(kept)
    views = {"crawl_fetch": crawl, "crawl_verdict": filterlist.apply(crawl, filterlist.variant("curated+public")), "exec_range": needed, "partition_record": partition_store.build(needed), "state_access": corpus.state_access(spark, sf_dir)}
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    for name, (parameters, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("js_functions", JsFunctions)
    spark.udtf.register("html_resources", HtmlResources)
