"""Index experiments on whole archives: sizes of both indices and index operations a snapshot, over resources of every type."""

from __future__ import annotations

from pyspark.sql import functions as F

from leanarchive.operators import metrics
from leanarchive.plans import sql
from leanarchive.plans.pipeline import Archive, run
from leanarchive.plans.registry import query
from leanarchive.plans.storage import fetches, union_all
from leanarchive.sources.shared import written

LAYOUTS = ("incumbent", "lean")
#: Bytes of a crawl-index entry: hash and container, or two offsets and container; hashes count 32, the rest 8 each.
ENTRY = {"incumbent": 40, "lean": 24}


def archives(spark, sf_dir) -> dict[str, Archive]:
    """Both designs over the same crawl, each packed once."""
    crawl = fetches(spark, sf_dir)
    out = {}
    for layout in LAYOUTS:
        a = run(crawl, layout)
        out[layout] = a.over(written(a.packed, f"packed-{layout}"))
    return out


def _held(layout: str) -> str:
    """CTEs that end in `kept` (fetches archived) and `stored` (their records): whole files of every type, or needed ranges of scripts and whole files of the rest."""
    both = sql.LISTS["curated+public"]
    firsts = "SELECT url, hash, CAST(0 AS BIGINT) AS start, min(len) AS stop, min((crawl_ts, snap)) AS own FROM kept WHERE {} GROUP BY url, hash"
    if layout == "incumbent":
        return f"{sql.FETCH}, kept AS (SELECT * FROM fetched), whole AS ({firsts.format('true')}), stored AS (SELECT url, hash, start, stop, own[1] AS crawl_ts, own[2] AS snap FROM whole)"
    return f"""{sql.FETCH}, kept AS (SELECT * FROM fetched WHERE NOT {both}), {sql.EXEC}, {sql.records()}, whole AS ({firsts.format("ext <> 'js'")}),
stored AS (SELECT url, hash, start, stop, crawl_ts, snap FROM records UNION ALL SELECT url, hash, start, stop, own[1], own[2] FROM whole)"""


def _size_sql(layout: str) -> str:
    key = "strlen(url)" if layout == "incumbent" else "strlen(url) + 32"
    by = "url" if layout == "incumbent" else "url, hash"
    # of a version's records, equal (hash, container) pairs are one entry in the incumbent; it has one record a version anyway
    return f"""SELECT 'crawl_{layout}' AS index, count(*) AS keys, sum(n) AS entries, sum(k + {ENTRY[layout]} * n) AS bytes FROM (WITH {_held(layout)} SELECT {by}, any_value({key}) AS k, count(*) AS n FROM stored GROUP BY {by})
UNION ALL SELECT 'serving_{layout}', count(*), sum(n), sum(k + 16 * n) FROM (WITH {_held(layout)}, served AS (SELECT url, crawl_ts, max(hash) AS hash FROM kept GROUP BY ALL)
SELECT a.url, a.crawl_ts, any_value(strlen(a.url) + 8) AS k, count(*) AS n FROM served a JOIN stored s ON a.url = s.url AND a.hash = s.hash GROUP BY a.url, a.crawl_ts)"""


@query("w26_index_size", f"SELECT index, CAST(keys AS BIGINT) AS keys, CAST(entries AS BIGINT) AS entries, CAST(bytes AS BIGINT) AS bytes FROM ({' UNION ALL '.join(_size_sql(x) for x in LAYOUTS)})")
def w26(spark, sf_dir):
    """Both indices of both archives, all types; hashes count 32 bytes, containers, offsets and times 8."""
    parts = []
    for layout, a in archives(spark, sf_dir).items():
        name = F.octet_length("url") + (0 if layout == "incumbent" else 32)
        parts += [metrics.index_size(a.crawl_index, f"crawl_{layout}", name, ENTRY[layout]), metrics.index_size(a.serving_index, f"serving_{layout}", F.octet_length("url") + 8, 16)]
    return union_all(parts)


def _io_sql(layout: str) -> str:
    return f"""(WITH {_held(layout)}, snaps AS (SELECT DISTINCT site, snap FROM kept),
writes AS (SELECT site, n.snap, (SELECT count(*) FROM stored s WHERE s.snap = n.snap) AS ios FROM snaps n),
each AS (SELECT url, hash, count(*) AS r FROM stored GROUP BY ALL),
reads AS (SELECT site, snap, sum(coalesce(r, 0)) AS ios FROM (SELECT DISTINCT site, snap, url, hash FROM kept) LEFT JOIN each USING (url, hash) GROUP BY ALL),
ops AS (SELECT 'crawl' AS op, * FROM writes UNION ALL SELECT 'serve', * FROM reads),
sites AS (SELECT op, site, quantile_cont(ios, 0.5) AS a, quantile_cont(ios, 0.9) AS b FROM ops GROUP BY ALL)
SELECT '{layout}' AS layout, op, round(quantile_cont(a, 0.5), 6) AS p50, round(quantile_cont(b, 0.5), 6) AS p90 FROM sites GROUP BY op)"""


@query("w36_index_io", " UNION ALL ".join(_io_sql(x) for x in LAYOUTS))
def w36(spark, sf_dir):
    """Crawl-index writes and serving-index reads a snapshot, all types on both sides."""
    return union_all([metrics.index_io(a.kept, a.packed, layout) for layout, a in archives(spark, sf_dir).items()])


@query(
    "w26b_index_by_type",
    " UNION ALL ".join(
        f"SELECT '{x}' AS layout, kind, CAST(count(*) AS BIGINT) AS records, count(DISTINCT (url, hash)) AS files FROM (WITH {_held(x)} SELECT CASE WHEN url LIKE '%.js' THEN 'script' ELSE 'other' END AS kind, url, hash FROM stored) GROUP BY kind" for x in LAYOUTS
    ),
)
def w26b(spark, sf_dir):
    """Records of scripts and of other types in both archives: the latter are the same."""
    kind = F.when(F.col("url").endswith(".js"), "script").otherwise("other").alias("kind")
    return union_all([a.packed.select(kind, "url", "hash").groupBy("kind").agg(F.count("*").alias("records"), F.count_distinct("url", "hash").alias("files")).select(F.lit(layout).alias("layout"), "kind", "records", "files") for layout, a in archives(spark, sf_dir).items()])
