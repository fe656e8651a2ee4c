"""Storage experiments: deduplication, filtering, pruning, indices and serving on the crawl tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.operators import curation, filterlist, metrics, partition_store, ranges, store
from leanarchive.plans import sql
from leanarchive.plans.registry import query
from leanarchive.sources import corpus
from leanarchive.sources.shared import written

BOTH = "curated+public"


def fetches(spark, sf_dir):
    return corpus.crawl_fetch(spark, sf_dir)


def kept_scripts(spark, sf_dir):
    return filterlist.apply(fetches(spark, sf_dir).where("ext = 'js'"), filterlist.variant(BOTH), mode="drop")


def executed(spark, sf_dir):
    return corpus.exec_ranges(kept_scripts(spark, sf_dir))


def records(spark, sf_dir):
    return partition_store.build(executed(spark, sf_dir))


def packed(spark, sf_dir, layout):
    return store.pack_records(records(spark, sf_dir) if layout == "lean" else store.whole_files(store.file_level(fetches(spark, sf_dir))))


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


@query(
    "w02_js_share_by_year",
    f"""WITH {sql.FETCH}, per AS (SELECT year(crawl_ts) AS year, snap, coalesce(sum(len) FILTER (ext = 'js'), 0) AS js, sum(len) AS b FROM fetched GROUP BY ALL)
SELECT CAST(year AS INTEGER) AS year, count(*) AS snapshots, round(quantile_cont(round(js / b, 6), 0.5), 6) AS median_share FROM per GROUP BY year""",
)
def w02(spark, sf_dir):
    per = metrics.js_share(fetches(spark, sf_dir).withColumn("year", F.year("crawl_ts")), ["year", "snap"])
    return per.groupBy("year").agg(F.count("*").alias("snapshots"), F.round(F.percentile("share", 0.5), 6).alias("median_share"))


@query("w03_file_dedup_storage", f"WITH {sql.FETCH}, {sql.FILES} SELECT ext, count(*) AS files, CAST(sum(len) AS BIGINT) AS bytes FROM files GROUP BY ext")
def w03(spark, sf_dir):
    return metrics.storage(store.file_level(fetches(spark, sf_dir)))


@query(
    "w04_dedup_plateau",
    f"""WITH {sql.FETCH}, {sql.FILES}, span AS (SELECT date_diff('day', DATE '1995-01-01', max(crawl_ts)::DATE) + 1 AS days FROM fetched),
g AS (SELECT CAST(date_diff('day', DATE '1995-01-01', f.ts::DATE) * 20 // days AS INTEGER) AS step, ext, len FROM files, span),
per AS (SELECT step, coalesce(sum(len) FILTER (ext = 'js'), 0) AS js, sum(len) AS b FROM g GROUP BY step),
run AS (SELECT step, CAST(sum(js) OVER (ORDER BY step) AS BIGINT) AS js_bytes, CAST(sum(b) OVER (ORDER BY step) AS BIGINT) AS bytes FROM per)
SELECT *, round(js_bytes / bytes, 6) AS share FROM run""",
)
def w04(spark, sf_dir):
    return metrics.plateau(fetches(spark, sf_dir))


def _popular_sql(where: str = "true") -> str:
    return f"popular AS (SELECT url, host, count(DISTINCT page) AS pages, count(DISTINCT site) AS sites FROM fetched WHERE third_party AND ext = 'js' AND {where} GROUP BY url, host)"


@query("w14_rule_popularity", f"WITH {sql.FETCH}, {_popular_sql()}, top AS (SELECT *, CAST(row_number() OVER (ORDER BY pages DESC, url) AS INTEGER) AS rank FROM popular WHERE pages >= 2) SELECT * FROM top WHERE rank <= 500")
def w14(spark, sf_dir):
    return curation.popular_scripts(fetches(spark, sf_dir), min_pages=2, top_k=500)


def _judged(f: DataFrame) -> DataFrame:
    """Judgement of each script: what the curated list would filter counts as non-functional."""
    hit = filterlist.verdicts(f, filterlist.variant("curated")).select("url", F.lit(True).alias("nonfunctional"))
    return f.select("url").distinct().join(hit, "url", "left").select("url", F.coalesce("nonfunctional", F.lit(False)).alias("nonfunctional"))


@query(
    "w14b_rule_proposals",
    f"""WITH {sql.FETCH}, u AS (SELECT DISTINCT url, host, {sql.CURATED} AS bad FROM fetched WHERE third_party AND ext = 'js'),
offers AS (
  SELECT url, bad, 1 AS p, 'domain' AS kind, host AS value FROM u UNION ALL SELECT url, bad, 2, 'file', regexp_extract(url, '([^/]*)$', 1) FROM u
  UNION ALL SELECT url, bad, 3, 'token', 'promo-sdk' FROM u WHERE contains(url, '/promo-sdk/')),
scored AS (SELECT p, kind, value, count(*) FILTER (bad) AS support, count(*) FILTER (bad) / count(*) AS precision FROM offers GROUP BY ALL),
good AS (SELECT * FROM scored WHERE precision >= 1 AND support > 0),
pick AS (SELECT kind, value, row_number() OVER (PARTITION BY url ORDER BY precision DESC, p, value) AS nth FROM offers JOIN good USING (p, kind, value) WHERE bad)
SELECT kind, value, support, precision FROM good WHERE (kind, value) IN (SELECT (kind, value) FROM pick WHERE nth = 1)""",
)
def w14b(spark, sf_dir):
    f = fetches(spark, sf_dir).where("third_party and ext = 'js'")
    return curation.propose_rules(curation.popular_scripts(f), _judged(f))


_NEW = f"""u AS (SELECT DISTINCT url, host, ({sql.CURATED} OR {sql.PUBLIC}) AS bad, {sql.CURATED} AS known FROM fetched WHERE third_party AND ext = 'js' AND site % 3 = 2),
offers AS (
  SELECT url, bad, known, 1 AS p, 'domain' AS kind, host AS value FROM u UNION ALL SELECT url, bad, known, 2, 'file', regexp_extract(url, '([^/]*)$', 1) FROM u
  UNION ALL SELECT url, bad, known, 3, 'token', 'promo-sdk' FROM u WHERE contains(url, '/promo-sdk/')),
good AS (SELECT p, kind, value FROM offers GROUP BY ALL HAVING bool_and(bad)),
pick AS (SELECT kind, value, row_number() OVER (PARTITION BY url ORDER BY p, value) AS nth FROM offers JOIN good USING (p, kind, value) WHERE bad)"""


def _transfer(spark, sf_dir):
    """(scripts of a held-out stratum of sites as judged by both lists, candidate rules proposed from them)."""
    f = fetches(spark, sf_dir).where("third_party and ext = 'js' and site % 3 = 2")
    hit = filterlist.verdicts(f, filterlist.variant(BOTH)).select("url", F.lit(True).alias("nonfunctional"))
    judged = f.select("url").distinct().join(hit, "url", "left").select("url", F.coalesce("nonfunctional", F.lit(False)).alias("nonfunctional"))
    return judged, curation.propose_rules(curation.popular_scripts(f), judged)


@query(
    "w15_rule_transfer",
    f"WITH {sql.FETCH}, {_NEW} SELECT kind, value, count(DISTINCT url) AS covers FROM offers WHERE bad AND NOT known AND (kind, value) IN (SELECT (kind, value) FROM pick WHERE nth = 1) GROUP BY ALL",
)
def w15(spark, sf_dir):
    """Rules proposed on sites of a held-out stratum, and how many scripts each covers that the curated list misses there."""
    return curation.rule_support(filterlist.variant("curated"), *_transfer(spark, sf_dir))


@query("w15b_fewest_rules")
def w15b(spark, sf_dir):
    """The fewest of those rules, greedily, that cover all of these scripts."""
    return curation.extra_rules_needed(filterlist.variant("curated"), *_transfer(spark, sf_dir))


@query(
    "w16_filter_verdicts",
    f"""WITH {sql.FETCH}, v AS (SELECT DISTINCT url, host, regexp_extract(url, '([^/]*)$', 1) AS file FROM fetched WHERE third_party AND ext = 'js'),
k AS (SELECT CASE WHEN host IN ('provider3.example.net', 'provider14.example.net', 'provider7.example.net', 'provider18.example.net') THEN 'domain'
  WHEN file IN ('hot-plate.js', 'red-widget.js', 'small-widget.js') THEN 'file' WHEN contains(url, 'promo-sdk') OR contains(url, '/old-rod.') THEN 'token' END AS rule_kind FROM v)
SELECT coalesce(rule_kind, 'kept') AS verdict, count(*) AS urls FROM k GROUP BY ALL""",
)
def w16(spark, sf_dir):
    f = fetches(spark, sf_dir)
    flagged = filterlist.apply(f.where("third_party and ext = 'js'").select("url", "third_party", "ext").distinct(), filterlist.variant(BOTH))
    return flagged.groupBy(F.coalesce("rule_kind", F.lit("kept")).alias("verdict")).agg(F.count("*").alias("urls"))


@query(
    "w16b_filter_scopes",
    f"""WITH {sql.FETCH} SELECT s.scope, count(*) FILTER (CASE s.scope WHEN 'any' THEN true WHEN 'third_party_any' THEN third_party ELSE third_party AND ext = 'js' END AND {sql.CURATED}) AS filtered, count(*) AS fetches
FROM fetched, (VALUES ('any'), ('third_party_any'), ('third_party_js')) s(scope) GROUP BY s.scope""",
)
def w16b(spark, sf_dir):
    f = fetches(spark, sf_dir)
    return union_all([filterlist.apply(f, filterlist.variant("curated"), scope=s).agg(F.lit(s).alias("scope"), F.count_if("is_filtered").alias("filtered"), F.count("*").alias("fetches")) for s in filterlist.SCOPES])


@query("w23_partition_store", f'WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()} SELECT url, hash, record_no, start, stop AS "end", snap FROM records')
def w23(spark, sf_dir):
    return records(spark, sf_dir).select("url", "hash", "record_no", "start", "end", "snap")


@query("w23b_range_union", f"WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')} SELECT count(*) AS islands, CAST(sum(stop - start) AS BIGINT) AS bytes FROM u")
def w23b(spark, sf_dir):
    return ranges.union_salted(executed(spark, sf_dir)).agg(F.count("*").alias("islands"), F.sum(F.col("end") - F.col("start")).alias("bytes"))


_HALF = "SELECT url, hash, start, stop, crawl_ts, snap FROM exec_range"


@query(
    "w23c_range_subtract",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, early AS ({_HALF} WHERE year(crawl_ts) < 1998), {sql.islands('exec_range', 'a')}, {sql.islands('early', 'b')},
both_sums AS (SELECT url, hash, sum(stop - start) AS n FROM a GROUP BY ALL), early_sums AS (SELECT url, hash, sum(stop - start) AS n FROM b GROUP BY ALL)
SELECT url, hash, CAST(x.n - coalesce(y.n, 0) AS BIGINT) AS missing, x.n = coalesce(y.n, 0) AS is_covered FROM both_sums x LEFT JOIN early_sums y USING (url, hash)""",
)
def w23c(spark, sf_dir):
    """What all snapshots need beyond what those before 1998 stored."""
    e = executed(spark, sf_dir).where("start < end")
    return ranges.covered(e, e.where("year(crawl_ts) < 1998"))


@query(
    "w23d_incremental_append",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()} SELECT CASE WHEN year(crawl_ts) < 1998 THEN 'base' ELSE 'batch' END AS part, count(*) AS records, CAST(sum(stop - start) AS BIGINT) AS bytes FROM records GROUP BY 1""",
)
def w23d(spark, sf_dir):
    """The store of earlier snapshots and what a later batch appends; together the store built at once. A part without records has no row."""
    e = executed(spark, sf_dir)
    base = partition_store.build(e.where("year(crawl_ts) < 1998"))
    more = partition_store.append(base, e.where("year(crawl_ts) >= 1998"))
    parts = union_all([x.agg(F.lit(n).alias("part"), F.count("*").alias("records"), F.sum(F.col("end") - F.col("start")).alias("bytes")) for n, x in (("base", base), ("batch", more))])
    return parts.where("records > 0")


def _breakdown_sql() -> str:
    parts = [f"SELECT {n} AS n, '{k}' AS stage, (SELECT sum(len) FROM (SELECT url, hash, min(len) AS len FROM fetched WHERE ext = 'js' AND NOT {cond} GROUP BY ALL)) AS bytes" for n, (k, cond) in enumerate((k, sql.LISTS[k]) for k in ("none", "curated", BOTH))]
    return f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')}, s AS ({' UNION ALL '.join(parts)} UNION ALL SELECT 3, '+pruning', (SELECT sum(stop - start) FROM u))
SELECT stage, CAST(bytes AS BIGINT) AS bytes, round(1 - bytes / first_value(bytes) OVER (ORDER BY n), 6) AS reduction_of_original, round(1 - bytes / coalesce(lag(bytes) OVER (ORDER BY n), bytes), 6) AS reduction_of_previous FROM s"""


@query("w24_storage_breakdown", _breakdown_sql())
def w24(spark, sf_dir):
    return metrics.storage_breakdown(fetches(spark, sf_dir), corpus.exec_ranges)


@query(
    "w25_storage_total",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.FILES}, {sql.islands('exec_range', 'u')}, rest AS (SELECT sum(len) AS b FROM files WHERE ext <> 'js'),
t AS (SELECT 'incumbent' AS config, (SELECT sum(len) FROM files WHERE ext = 'js') AS js UNION ALL SELECT 'filter_only', (SELECT sum(len) FROM (SELECT min(len) AS len FROM kept WHERE ext = 'js' GROUP BY url, hash))
  UNION ALL SELECT 'lean', (SELECT sum(stop - start) FROM u)
  UNION ALL SELECT 'no_third_party', (SELECT sum(len) FROM (SELECT min(len) AS len FROM fetched WHERE ext = 'js' AND NOT third_party GROUP BY url, hash)))
SELECT config, CAST(js AS BIGINT) AS js_bytes, CAST(b AS BIGINT) AS other_bytes, round(1 - (js + b) / ((SELECT js FROM t WHERE config = 'incumbent') + b), 6) AS reduction FROM t, rest""",
)
def w25(spark, sf_dir):
    files = metrics.flagged_files(fetches(spark, sf_dir), {"filtered": filterlist.variant(BOTH)})
    js = F.col("ext") == "js"

    def size(keep):
        return F.sum(F.when(keep, F.col("len")))

    sums = files.agg(size(js).alias("a"), size(js & ~F.col("filtered")).alias("b"), size(js & ~F.col("third_party")).alias("c"), size(~js).alias("other_bytes"))
    kinds = sums.selectExpr("stack(3, 'incumbent', a, 'filter_only', b, 'no_third_party', c) as (config, js_bytes)", "other_bytes")
    lean = ranges.union(executed(spark, sf_dir)).agg(F.sum(F.col("end") - F.col("start")).alias("js_bytes")).select(F.lit("lean").alias("config"), "js_bytes")
    rows = kinds.unionByName(lean.crossJoin(sums.select("other_bytes")))
    first = rows.where("config = 'incumbent'").select((F.col("js_bytes") + F.col("other_bytes")).alias("whole"))
    return rows.crossJoin(F.broadcast(first)).select("config", "js_bytes", "other_bytes", F.round(1 - (F.col("js_bytes") + F.col("other_bytes")) / F.col("whole"), 6).alias("reduction"))


PACKED_SQL = {"lean": f"{sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()}, {sql.packed()}", "incumbent": f"{sql.FETCH}, {sql.FILES}, {sql.WHOLE}, {sql.packed('whole')}"}


def _crawl_entries(layout: str) -> str:
    if layout == "incumbent":
        return "SELECT url, CAST(row_number() OVER (PARTITION BY url ORDER BY hash, container) - 1 AS INTEGER) AS pos, hash, container FROM (SELECT DISTINCT url, hash, container FROM packed)"
    return 'SELECT url, hash, CAST(row_number() OVER (PARTITION BY url, hash ORDER BY start, stop, container) - 1 AS INTEGER) AS pos, start, stop AS "end", container FROM packed'


def _serving_entries(source: str) -> str:
    return f"""SELECT url, crawl_ts, CAST(row_number() OVER (PARTITION BY url, crawl_ts ORDER BY container, "offset") - 1 AS INTEGER) AS pos, container, "offset"
FROM (SELECT url, crawl_ts, max(hash) AS hash FROM {source} GROUP BY ALL) a JOIN (SELECT url, hash, container, "offset" FROM packed) USING (url, hash)"""


for _layout in ("incumbent", "lean"):

    @query(f"w28_crawl_index_{_layout}", f"WITH {PACKED_SQL[_layout]} {_crawl_entries(_layout)}")
    def w28(spark, sf_dir, layout=_layout):
        return store.exploded(store.crawl_index(packed(spark, sf_dir, layout), layout))

    @query(f"w29_serving_index_{_layout}", f"WITH {PACKED_SQL[_layout]} {_serving_entries('fetched' if _layout == 'incumbent' else '(SELECT * FROM kept WHERE ext = $$js$$)')}")
    def w29(spark, sf_dir, layout=_layout):
        asked = fetches(spark, sf_dir) if layout == "incumbent" else kept_scripts(spark, sf_dir)
        return store.exploded(store.serving_index(packed(spark, sf_dir, layout), asked, layout))


@query("w27_records_per_file", f"WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()}, n AS (SELECT count(*) AS records FROM records GROUP BY url, hash) SELECT records, count(*) AS files FROM n GROUP BY records")
def w27(spark, sf_dir):
    return metrics.records_per_file(records(spark, sf_dir))


_REQUESTS = "requests AS (SELECT DISTINCT url, crawl_ts + to_days(g) AS ts FROM kept, (VALUES (0), (1), (30)) v(g) WHERE ext = 'js')"
for _asof in ("exact", "backward"):

    @query(
        f"w42_serve_asof_{_asof}",
        f"""WITH {PACKED_SQL['lean']}, {_REQUESTS}, known AS (SELECT url, crawl_ts, max(hash) AS hash FROM kept WHERE ext = 'js' GROUP BY ALL),
chosen AS (SELECT r.url, r.ts, k.hash FROM requests r {'LEFT JOIN known k ON r.url = k.url AND r.ts = k.crawl_ts' if _asof == 'exact' else 'ASOF LEFT JOIN known k ON r.url = k.url AND r.ts >= k.crawl_ts'})
SELECT c.url, c.ts, c.hash, count(p.container) AS records, CAST(coalesce(sum(p.length), 0) AS BIGINT) AS bytes FROM chosen c LEFT JOIN packed p ON c.url = p.url AND c.hash = p.hash GROUP BY ALL""",
    )
    def w42(spark, sf_dir, asof=_asof):
        known = kept_scripts(spark, sf_dir)
        days = F.explode(F.array(*[F.expr(f"crawl_ts + interval {n} days") for n in (0, 1, 30)]))
        asked = known.select("url", days.alias("ts")).distinct()
        served = store.serve(packed(spark, sf_dir, "lean"), known, asked, asof)
        return served.groupBy("url", "ts", "hash").agg(F.count("container").alias("records"), F.coalesce(F.sum(F.col("end") - F.col("start")), F.lit(0)).cast("long").alias("bytes"))


@query(
    "w42n_serve_asof_nearest",
    f"""WITH {PACKED_SQL['lean']}, known AS (SELECT url, crawl_ts, max(hash) AS hash FROM kept WHERE ext = 'js' GROUP BY ALL), r AS (SELECT DISTINCT url, crawl_ts + to_days(20) AS ts FROM kept WHERE ext = 'js'),
chosen AS (SELECT r.url, r.ts, arg_min(k.hash, (abs(date_diff('day', k.crawl_ts::DATE, r.ts::DATE)), k.crawl_ts)) AS hash FROM r JOIN known k ON r.url = k.url GROUP BY ALL)
SELECT c.url, c.ts, c.hash, p.start, p.stop AS "end", p.container, p."offset" FROM chosen c LEFT JOIN packed p ON c.url = p.url AND c.hash = p.hash""",
)
def w42n(spark, sf_dir):
    known = kept_scripts(spark, sf_dir)
    asked = known.select("url", F.expr("crawl_ts + interval 20 days").alias("ts")).distinct()
    return store.serve(packed(spark, sf_dir, "lean"), known, asked, "nearest")


_BODY = "substr(repeat(r.hash, CAST(ceil(l.len / 64) AS INTEGER)), 1, CAST(l.len AS INTEGER))"


@query(
    "w65_reassembly",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()}, l AS (SELECT url, hash, min(len) AS len FROM kept GROUP BY ALL),
each AS (SELECT r.url, r.hash, r.start, r.stop, {_BODY} AS body, coalesce(lag(r.stop) OVER (PARTITION BY r.url, r.hash ORDER BY r.start), 0) AS past FROM records r JOIN l ON r.url = l.url AND r.hash = l.hash),
parts AS (SELECT url, hash, string_agg(substr(body, start + 1, stop - start), '' ORDER BY start) AS a, string_agg(repeat(' ', CAST(start - past AS INTEGER)) || substr(body, start + 1, stop - start), '' ORDER BY start) AS b FROM each GROUP BY ALL)
SELECT url, hash, h.holes, length(CASE h.holes WHEN 'omit' THEN a ELSE b END) AS bytes, md5(CASE h.holes WHEN 'omit' THEN a ELSE b END) AS digest FROM parts, (VALUES ('omit'), ('blank')) h(holes)""",
)
def w65(spark, sf_dir):
    """Bodies that stored ranges give, holes left out or blank; contents are made up from hashes."""
    kept = kept_scripts(spark, sf_dir)
    body = F.substring(F.expr("repeat(hash, cast(ceil(len / 64) as int))"), F.lit(1), F.col("len").cast("int")).cast("binary")
    content = kept.groupBy("url", "hash").agg(F.min("len").alias("len")).select("url", "hash", body.alias("content"))
    r = written(records(spark, sf_dir).select("url", "hash", "start", "end"), "records")
    return union_all([store.assemble(r, content, holes).select("url", "hash", F.lit(holes).alias("holes"), F.octet_length("body").cast("long").alias("bytes"), F.md5("body").alias("digest")) for holes in ("omit", "blank")])


@query(
    "w53_filter_cascade",
    f"""WITH RECURSIVE {sql.FETCH}, flagged AS (SELECT snap, seq, initiator_seq AS up, {sql.LISTS['curated']} AS hit FROM fetched),
blocked AS (SELECT snap, seq, 0 AS depth FROM flagged WHERE hit UNION ALL SELECT f.snap, f.seq, b.depth + 1 FROM flagged f JOIN blocked b ON f.snap = b.snap AND f.up = b.seq AND f.up <> f.seq WHERE NOT f.hit)
SELECT depth, count(*) AS fetches FROM blocked GROUP BY depth""",
)
def w53(spark, sf_dir):
    flagged = filterlist.apply(fetches(spark, sf_dir), filterlist.variant("curated"))
    return filterlist.cascade(flagged).groupBy("depth").agg(F.count("*").alias("fetches"))


@query(
    "w54_public_list_exceptions",
    f"""WITH {sql.FETCH} SELECT count(*) FILTER ({sql.PUBLIC}) AS matched, count(*) FILTER ({sql.PUBLIC} AND host = 'provider7.example.net' AND regexp_extract(url, '([^/]*)$', 1) = 'old-rod.js') AS saved
FROM (SELECT DISTINCT url, host FROM fetched WHERE third_party AND ext = 'js')""",
)
def w54(spark, sf_dir):
    """How many script URLs the public list matches, and how many an exception for one host and file, in whatever folder, saves."""
    urls = fetches(spark, sf_dir).where("third_party and ext = 'js'")
    rules = filterlist.parse_public(filterlist.PUBLIC_TEXT.splitlines())
    allow = filterlist.parse_public(["@@||provider7.example.net/old-rod.js|", "@@||provider7.example.net/*/old-rod.js|"])
    n = filterlist.verdicts(urls, rules).agg(F.count("*").alias("matched"))
    m = filterlist.verdicts(urls, [*rules, *allow]).agg(F.count("*").alias("left"))
    return n.crossJoin(m).select("matched", (F.col("matched") - F.col("left")).alias("saved"))


#: Lists in public syntax, each with what it matches in DuckDB's words (url, host, ext, third_party, site).
_PUBLIC_LISTS = {
    "host_exception": (["||provider7.example.net^", "||provider18.example.net^", "@@||provider18.example.net^"], "host = 'provider7.example.net'"),
    "parent_host": (["||example.net^$third-party", "@@||provider3.example.net/"], "host LIKE '%.example.net' AND host <> 'provider3.example.net'"),
    "path_exception": (["||provider7.example.net^", "@@||provider7.example.net/promo-sdk/*.js|"], "host = 'provider7.example.net' AND NOT url LIKE 'https://provider7.example.net/promo-sdk/%.js'"),
    "deeper_path_stays": (["||provider3.example.net/old-", "||provider13.example.net/"], "url LIKE 'https://provider3.example.net/old-%' OR host = 'provider13.example.net'"),
    "wildcard": (["||example.net/*-widget.js|"], "host LIKE '%.example.net' AND url LIKE '%/%-widget.js'"),
    "separator": (["^promo-sdk^"], "url LIKE '%/promo-sdk/%'"),
    "types": (["||provider7.example.net^$image", "||provider14.example.net^$~script", "/old-$font,stylesheet"], "(host = 'provider7.example.net' AND ext = 'jpg') OR (host = 'provider14.example.net' AND ext <> 'js') OR (url LIKE '%/old-%' AND ext IN ('woff', 'css'))"),
    "first_party": (["/old-$~third-party,script"], "url LIKE '%/old-%' AND NOT third_party AND ext = 'js'"),
    "page_domains": (["/old-$domain=site3.example.com|example.org", "/red-$domain=~site4.example.com"], "(url LIKE '%/old-%' AND site = 3) OR (url LIKE '%/red-%' AND site <> 4)"),
    "regular_expression": ([r"/provider(7|18)\.example\.net\/[a-m]/"], "regexp_matches(url, 'provider(7|18)[.]example[.]net/[a-m]')"),
    "start_anchor": (["|https://provider3.", "|http://provider7."], "url LIKE 'https://provider3.%'"),
}


@query("w54b_public_list_syntax", " UNION ALL ".join(f"SELECT '{k}' AS list, count(*) AS fetches, count(DISTINCT url) AS urls FROM (WITH {sql.FETCH} SELECT url FROM fetched WHERE {cond})" for k, (_, cond) in _PUBLIC_LISTS.items()))
def w54b(spark, sf_dir):
    """What lists in each shape of the public syntax filter among all fetches: exceptions, wildcards, separators, anchors, types, parties, page domains."""
    f = fetches(spark, sf_dir).select("url", "ext", "third_party", F.concat(F.lit("site"), "site", F.lit(".example.com")).alias("page_host"))
    f = written(f.groupBy("url", "ext", "third_party", "page_host").agg(F.count("*").alias("n")), "contexts")
    zero = F.lit(0).cast("long")
    return union_all([filterlist.apply(f, filterlist.parse_public(lines), scope="any").where("is_filtered").agg(F.lit(k).alias("list"), F.coalesce(F.sum("n"), zero).alias("fetches"), F.count_distinct("url").alias("urls")) for k, (lines, _) in _PUBLIC_LISTS.items()])


_POLICY = {"all": "SELECT url, hash, CAST(0 AS BIGINT) AS start, len AS stop FROM exec_range", "load_only": "SELECT url, hash, start, stop FROM exec_range WHERE phase = 'load'", "load_plus_handlers": "SELECT url, hash, start, stop FROM exec_range", "registered_only": "SELECT url, hash, start, stop FROM exec_range WHERE phase = 'handler' AND registered"}


@query(
    "w59_coverage_policies",
    " UNION ALL ".join(f"(WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, p AS ({s}), {sql.islands('p', 'u')} SELECT '{k}' AS policy, CAST(sum(stop - start) AS BIGINT) AS bytes, count(*) AS ranges FROM u)" for k, s in _POLICY.items()),
)
def w59(spark, sf_dir):
    e = executed(spark, sf_dir)
    return union_all([ranges.union(store.retained(e, p)).agg(F.lit(p).alias("policy"), F.sum(F.col("end") - F.col("start")).alias("bytes"), F.count("*").alias("ranges")) for p in store.POLICIES])


@query(
    "w59b_coverage_ratio",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')}, k AS (SELECT url, hash, sum(stop - start) AS kept FROM u GROUP BY ALL), s AS (SELECT url, hash, max(len) AS len FROM exec_range GROUP BY ALL)
SELECT url, hash, len, CAST(coalesce(kept, 0) AS BIGINT) AS kept, round(coalesce(kept, 0) / len, 6) AS ratio FROM s LEFT JOIN k USING (url, hash)""",
)
def w59b(spark, sf_dir):
    return store.coverage_ratio(executed(spark, sf_dir))


@query(
    "w61_prior_snapshot_repair",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, early AS ({_HALF} WHERE year(crawl_ts) < 1998), probe AS (SELECT url, hash, CAST(0 AS BIGINT) AS start, len AS stop FROM fetched WHERE ext = 'js' AND crawl_ts = (SELECT max(crawl_ts) FROM fetched)),
more AS (SELECT url, hash, start, stop FROM early UNION ALL SELECT p.* FROM probe p WHERE (p.url, p.hash) IN (SELECT (url, hash) FROM early)), {sql.islands('early', 'a')}, {sql.islands('more', 'b')}
SELECT (SELECT CAST(sum(stop - start) AS BIGINT) FROM a) AS bytes_before, (SELECT CAST(sum(stop - start) AS BIGINT) FROM b) AS bytes_after""",
)
def w61(spark, sf_dir):
    """Bytes served for early snapshots' scripts before and after one late crawl with everything off."""
    f = fetches(spark, sf_dir).where("ext = 'js'")
    early = executed(spark, sf_dir).where("year(crawl_ts) < 1998").select("url", "hash", "start", "end")
    last = f.agg(F.max("crawl_ts").alias("last"))
    probe = f.join(F.broadcast(last), F.col("crawl_ts") == F.col("last")).select("url", "hash", F.lit(0).cast("long").alias("start"), F.col("len").alias("end")).join(early.where("start < end").select("url", "hash").distinct(), ["url", "hash"], "left_semi")
    size = F.sum(F.col("end") - F.col("start"))
    return ranges.union(early).agg(size.alias("bytes_before")).crossJoin(ranges.union(early.unionByName(probe)).agg(size.alias("bytes_after")))


@query(
    "w33_storage_invariants",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')}, s AS (SELECT url, hash, sum(stop - start) AS served FROM u GROUP BY ALL), l AS (SELECT url, hash, max(len) AS len FROM exec_range GROUP BY ALL)
SELECT count(*) AS files, count(*) FILTER (served <= len) AS within FROM s JOIN l USING (url, hash)""",
)
def w33b(spark, sf_dir):
    """Files whose served union is at most the original: all."""
    return store.coverage_ratio(executed(spark, sf_dir)).where("kept > 0").agg(F.count("*").alias("files"), F.count_if(F.col("kept") <= F.col("len")).alias("within"))
