"""The whole crawl, from fetches to serving index, in every configuration that the experiments compare."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.operators import filterlist, partition_store, store
from leanarchive.plans import sql
from leanarchive.plans.registry import query
from leanarchive.plans.storage import fetches
from leanarchive.sources import corpus


@dataclass(frozen=True)
class Config:
    """rules: filter list variant; policy: which code of a kept script is stored, None for whole files with file-level deduplication."""

    rules: str = "curated+public"
    policy: str | None = "load_plus_handlers"
    third_party: bool = True
    matcher: str = "querystrip"
    pin: str = "pin_client"


CONFIGS = {
    "incumbent": Config("none", None, matcher="exact", pin="none"),
    "lean_off": Config("none", None),
    "filter_only": Config(policy=None),
    "lean": Config(),
    "no_third_party": Config("none", None, third_party=False),
    "registered_only": Config(policy="registered_only"),
}


@dataclass
class Archive:
    """Plans of one configuration's archive; nothing runs until one is used."""

    kept: DataFrame
    records: DataFrame
    packed: DataFrame
    crawl_index: DataFrame
    serving_index: DataFrame
    layout: str = "lean"

    def over(self, packed: DataFrame) -> Archive:
        """The same archive with both indices made of `packed`, its packed records read from elsewhere."""
        return Archive(self.kept, self.records, packed, store.crawl_index(packed, self.layout), store.serving_index(packed, self.kept, self.layout), self.layout)


def run(crawl: DataFrame, config: str | Config, exec_of: Callable[[DataFrame], DataFrame] = corpus.exec_ranges) -> Archive:
    """Filter, retain, partition, pack and index a crawl.

    Scripts are stored by the configuration's policy, everything else whole.
    exec_of gives the ranges that loading and firing every handler once ran.
    """
    c = CONFIGS[config] if isinstance(config, str) else config
    kept = filterlist.apply(crawl, filterlist.variant(c.rules), mode="drop") if c.rules != "none" else crawl
    if not c.third_party:
        kept = kept.where((F.col("ext") != "js") | ~F.col("third_party"))
    rest = store.whole_files(store.file_level(kept.where("ext <> 'js'")))
    js = kept.where("ext = 'js'")
    if c.policy is None:
        scripts = store.whole_files(store.file_level(js))
    else:
        scripts = partition_store.build(store.retained(exec_of(js), c.policy))
    columns = ["url", "hash", "start", "end", "snap", "crawl_ts", "record_no"]
    records = rest.select(columns).unionByName(scripts.select(columns))
    packed = store.pack_records(records)
    layout = "incumbent" if c.policy is None else "lean"
    return Archive(kept, records, packed, store.crawl_index(packed, layout), store.serving_index(packed, kept, layout), layout)


def _files(where: str) -> str:
    return f"SELECT count(*) AS records, sum(len) AS bytes FROM (SELECT min(len) AS len FROM fetched WHERE {where} GROUP BY url, hash)"


NOT_JS = "ext <> 'js'"


def _sql() -> str:
    both = sql.LISTS["curated+public"]
    whole = {"incumbent": "true", "lean_off": "true", "filter_only": f"NOT {both}", "no_third_party": "NOT (ext = 'js' AND third_party)"}
    parts = [f"SELECT '{k}' AS config, * FROM (WITH {sql.FETCH} {_files(w)})" for k, w in whole.items()]
    for k, w in (("lean", "true"), ("registered_only", "phase = 'handler' AND registered")):
        parts.append(
            f"SELECT '{k}', a.records + b.records, a.bytes + b.bytes FROM (WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, chosen AS (SELECT * FROM exec_range WHERE {w}), {sql.records('chosen')} SELECT count(*) AS records, sum(stop - start) AS bytes FROM records) a, (WITH {sql.FETCH} {_files(NOT_JS)}) b"
        )
    return f"SELECT config, CAST(records AS BIGINT) AS records, CAST(bytes AS BIGINT) AS bytes FROM ({' UNION ALL '.join(parts)})"


@query("w63_pipeline_configs", _sql())
def w63(spark, sf_dir):
    """Records and bytes of the whole archive in each configuration."""
    crawl = fetches(spark, sf_dir)
    rows = [run(crawl, k).records.agg(F.lit(k).alias("config"), F.count("*").alias("records"), F.sum(F.col("end") - F.col("start")).alias("bytes")) for k in CONFIGS]
    return reduce(DataFrame.unionByName, rows)
