"""DuckDB forms of the derived tables, as common table expressions."""

FETCH = """fetched AS (
  SELECT *, 'https://' || file AS url, sha256(file || '#' || ver) AS hash,
         CAST(1000 + (length(fname) * 7919 + length(host) * 3571 + length(dir) * 911 + ver * 37) % 40000 AS BIGINT) AS len
  FROM (
    SELECT *, host || '/' || dir || fname || '.' || ext AS file FROM (
      SELECT c_nationkey AS site, o_custkey AS page, o_orderkey AS snap, o_orderdate AS crawl_ts, seq,
             CASE WHEN seq > 1 THEN CAST(seq // 2 AS INTEGER) END AS initiator_seq, l_suppkey % 10 >= 3 AS third_party,
             CASE WHEN l_suppkey % 10 >= 3 THEN 'provider' || (l_suppkey % 20) || '.example.net' ELSE 'site' || c_nationkey || '.example.com' END AS host,
             CASE WHEN p_type = 'PROMO' THEN 'promo-sdk/' ELSE '' END AS dir, replace(p_name, ' ', '-') AS fname,
             CASE WHEN p_type IN ('PROMO', 'STANDARD', 'SMALL') THEN 'js' WHEN p_type = 'LARGE' THEN 'jpg' WHEN p_type = 'ECONOMY' THEN 'css' ELSE 'woff' END AS ext,
             CAST(year(l_shipdate) // 4 AS INTEGER) AS ver, CAST(l_quantity AS INTEGER) AS q, CAST(round(l_discount * 100) AS INTEGER) AS d,
             CAST(round(l_tax * 100) AS INTEGER) AS t, l_returnflag AS rf, CAST(l_partkey % 7 AS INTEGER) AS z, o_orderpriority AS priority
      FROM (SELECT *, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) AS INTEGER) AS seq FROM lineitem)
      JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey)))"""

IN_SCOPE = "(third_party AND ext = 'js')"
CURATED = "(host IN ('provider3.example.net', 'provider14.example.net') OR regexp_extract(url, '([^/]*)$', 1) IN ('hot-plate.js', 'red-widget.js', 'small-widget.js') OR contains(lower(url), 'promo-sdk'))"
PUBLIC = "(host IN ('provider7.example.net', 'provider18.example.net') OR contains(lower(url), '/old-rod.'))"
LISTS = {"none": "false", "curated": f"({IN_SCOPE} AND {CURATED})", "public": f"({IN_SCOPE} AND {PUBLIC})", "curated+public": f"({IN_SCOPE} AND ({CURATED} OR {PUBLIC}))"}

KEPT = f"kept AS (SELECT * FROM fetched WHERE NOT {LISTS['curated+public']})"
#: Needed ranges of unfiltered scripts (third-party or not), by phase.
EXEC = """exec_range AS (
  SELECT site, page, snap, crawl_ts, url, hash, len, third_party, 'load' AS phase, len * (d // 6 * 5) // 100 AS start,
         len * (d // 6 * 5 + ((q + 24) // 25) * 25) // 100 AS stop, rf = 'R' AS registered, seq FROM kept WHERE ext = 'js'
  UNION ALL
  SELECT site, page, snap, crawl_ts, url, hash, len, third_party, 'handler', len * (60 + t // 5 * 10) // 100, len * (75 + t // 5 * 10) // 100, rf = 'R', seq FROM kept WHERE ext = 'js' AND rf <> 'N')"""


def records(source: str = "exec_range", name: str = "records") -> str:
    """CTEs that end in `name`: url, hash, start, stop, crawl_ts, snap, record_no of the partition store of `source`."""
    return f"""{name}_firsts AS (SELECT url, hash, start, stop, min(struct_pack(ts := crawl_ts, snap := snap)) AS owner FROM {source} WHERE start < stop GROUP BY ALL),
{name}_points AS (SELECT DISTINCT url, hash, unnest([start, stop]) AS p FROM {name}_firsts),
{name}_segments AS (SELECT url, hash, p AS start, lead(p) OVER (PARTITION BY url, hash ORDER BY p) AS stop FROM {name}_points),
{name}_owned AS (
  SELECT s.url, s.hash, s.start, s.stop, min(f.owner) AS owner FROM {name}_segments s JOIN {name}_firsts f ON s.url = f.url AND s.hash = f.hash AND f.start <= s.start AND f.stop > s.start
  WHERE s.stop IS NOT NULL GROUP BY ALL),
{name}_marked AS (
  SELECT *, CASE WHEN lag(stop) OVER w = start AND lag(owner) OVER w = owner THEN 0 ELSE 1 END AS fresh FROM {name}_owned WINDOW w AS (PARTITION BY url, hash ORDER BY start)),
{name}_numbered AS (SELECT *, CAST(sum(fresh) OVER (PARTITION BY url, hash ORDER BY start ROWS UNBOUNDED PRECEDING) AS BIGINT) AS record_no FROM {name}_marked),
{name} AS (SELECT url, hash, record_no, min(start) AS start, max(stop) AS stop, any_value(owner).ts AS crawl_ts, any_value(owner).snap AS snap FROM {name}_numbered GROUP BY url, hash, record_no)"""


def islands(source: str, name: str) -> str:
    """CTEs that end in `name`: url, hash, start, stop of the disjoint union of `source`."""
    return f"""{name}_d AS (SELECT DISTINCT url, hash, start, stop FROM {source} WHERE start < stop),
{name}_r AS (SELECT *, max(stop) OVER (PARTITION BY url, hash ORDER BY start, stop ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach FROM {name}_d),
{name}_i AS (SELECT *, sum(CASE WHEN reach IS NULL OR start > reach THEN 1 ELSE 0 END) OVER (PARTITION BY url, hash ORDER BY start, stop ROWS UNBOUNDED PRECEDING) AS island FROM {name}_r),
{name} AS (SELECT url, hash, island, min(start) AS start, max(stop) AS stop FROM {name}_i GROUP BY ALL)"""


def packed(source: str = "records", name: str = "packed", buckets: int = 4) -> str:
    return f"""{name}_c AS (
  SELECT *, strftime(crawl_ts, '%Y%m%d') || '-' || (CAST('0x' || substr(md5(url), 1, 4) AS INTEGER) % {buckets}) AS container, stop - start AS length FROM {source}),
{name} AS (SELECT *, CAST(sum(length) OVER (PARTITION BY container ORDER BY crawl_ts, snap, url, hash, start ROWS UNBOUNDED PRECEDING) AS BIGINT) - length AS "offset" FROM {name}_c)"""


FILES = "files AS (SELECT url, hash, min(len) AS len, min(ext) AS ext, min(struct_pack(ts := crawl_ts, snap := snap)) AS f, count(*) AS copies FROM fetched GROUP BY url, hash)"
WHOLE = "whole AS (SELECT url, hash, CAST(0 AS BIGINT) AS start, len AS stop, f.snap AS snap, f.ts AS crawl_ts FROM files)"

ACCESS = {
    v: f"""access AS (
  SELECT page, action || '/' || (k % 4) AS handler, CASE action WHEN 'signup' THEN 'FORM' WHEN 'purchase' THEN 'INPUT' WHEN 'click' THEN 'A' ELSE 'DIV' END AS tag,
         action IN ('signup', 'purchase') AS has_action, {key} AS key, CASE WHEN event_id % 2 = 0 THEN 'write' ELSE 'read' END AS mode, floor(value) % 3 = 0 AS in_branch,
         CASE event_id % 11 WHEN 0 THEN 'date' WHEN 1 THEN 'random' END AS api, action
  FROM (SELECT user_id AS page, event_type AS action, CAST(json_extract(props, '$.k') AS INTEGER) AS k, event_id, value FROM events WHERE event_type <> 'error'))"""
    for v, key in (("server_only", "CASE WHEN action IN ('click', 'view') THEN 'local:' || action || '/' || (k % 4) || ':' || k ELSE 'shared:' || k END"), ("all", "'shared:' || k"))
}

ERRORS = """errors AS (
  SELECT user_id AS page, CAST(ts AS DATE) AS day, count(*) FILTER (event_type = 'error' AND event_id % 2 = 0) AS live_errors,
         count(*) FILTER (event_type = 'error' AND event_id % 2 = 1) AS archived_errors, count(*) FILTER (event_type = 'error') AS errors
  FROM events GROUP BY ALL)"""

STORED = """stored AS (
  SELECT site, snap AS page, CAST(2 * seq AS INTEGER) AS pos, CASE z WHEN 0 THEN url || '?w=1920' WHEN 3 THEN url || '?t=' || snap ELSE url END AS url, len FROM fetched)"""
ASKED = {
    True: """asked AS (
  SELECT site, snap AS page, CAST(2 * seq AS INTEGER) AS pos, CASE z WHEN 0 THEN url || '?w=1920' WHEN 3 THEN url || '?t=' || (snap + 1) ELSE url END AS url, len FROM fetched)""",
    False: r"""asked AS (
  SELECT site, snap AS page, CAST(2 * seq AS INTEGER) AS pos,
         CASE z WHEN 0 THEN url || '?w=375' WHEN 1 THEN regexp_replace(url, '\.([a-z]+)$', '-m.\1') WHEN 3 THEN url || '?t=' || (snap + 1) ELSE url END AS url, len FROM fetched WHERE z <> 2
  UNION ALL SELECT site, snap, CAST(2 * seq + 1 AS INTEGER), url || '?extra', len FROM fetched WHERE z = 4)""",
}


def matches(key: str, name: str = "matched") -> str:
    """CTE of requests with the crawled row each takes, one to one in order, by equal `key` of url."""
    return f"""{name} AS (
  SELECT a.*, s.pos AS crawl_pos FROM (SELECT *, {key} AS k, row_number() OVER (PARTITION BY page, {key} ORDER BY pos) AS nth FROM asked) a
  LEFT JOIN (SELECT *, {key} AS k, row_number() OVER (PARTITION BY page, {key} ORDER BY pos) AS nth FROM stored) s ON a.page = s.page AND a.k = s.k AND a.nth = s.nth)"""


STRIP = "regexp_replace(url, '[?#].*$', '')"
KEYS = {"exact": "url", "querystrip": STRIP}

PAIRS = {
    "all": r"""p AS (SELECT page_id, url, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS page, page_id % 5 AS k FROM pages),
stored AS (SELECT page, page_id AS pos, url FROM p),
asked AS (SELECT page, page_id AS pos, CASE k WHEN 0 THEN url WHEN 1 THEN regexp_replace(url, '[?#].*$', '') || '?cb=' || (page_id * 7919 % 100000)
  WHEN 2 THEN regexp_replace(url, '([0-9]+)', '\1' || (page_id % 10), 'g') ELSE url || '-m' END AS url FROM p WHERE k <> 4)""",
    "drp": r"""p AS (SELECT page_id, url, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS page, page_id % 5 AS k FROM pages),
stored AS (SELECT page, page_id AS pos, url FROM p),
asked AS (SELECT page, page_id AS pos, CASE k WHEN 1 THEN regexp_replace(url, '[?#].*$', '') || '?cb=' || (page_id * 7919 % 100000) ELSE url END AS url FROM p)""",
}
