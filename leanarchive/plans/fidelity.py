"""Fidelity experiments: divergence between loads, URL matching, replay with pinned clients, visual and state equality."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.operators import matching, metrics, replay
from leanarchive.operators.handlers import archive_functional
from leanarchive.plans import sql
from leanarchive.plans.registry import query
from leanarchive.sources import corpus
from leanarchive.sources.shared import written


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


@query(
    "w05_error_compare",
    f"WITH {sql.ERRORS}, k AS (SELECT 'live' AS side, live_errors AS n FROM errors UNION ALL SELECT 'archived', archived_errors FROM errors), c AS (SELECT side, n, count(*) AS pages FROM k GROUP BY ALL) SELECT side, n, pages, round(sum(pages) OVER (PARTITION BY side ORDER BY n) / sum(pages) OVER (PARTITION BY side), 6) AS share FROM c",
)
def w05(spark, sf_dir):
    log = corpus.error_log(spark, sf_dir)
    return union_all([_cdf(log, s, c) for s, c in (("live", "live_errors"), ("archived", "archived_errors"))])


def _cdf(log: DataFrame, side: str, column: str) -> DataFrame:
    return metrics.cdf(log.select(F.col(column).alias("value")), "value").select(F.lit(side).alias("side"), F.col("value").alias("n"), F.col("n").alias("pages"), "share")


def _loads(spark, sf_dir, pinned):
    return corpus.client_requests(corpus.crawl_fetch(spark, sf_dir), pinned)


_FB = f"{sql.FETCH}, {sql.STORED}, {sql.ASKED[False]}, {sql.matches(sql.KEYS['exact'])}"


@query(
    "w06_failed_bytes",
    f"WITH {_FB}, per AS (SELECT page, round(coalesce(sum(len) FILTER (crawl_pos IS NULL), 0) / sum(len), 6) AS f FROM matched GROUP BY page) SELECT round(quantile_cont(f, 0.5), 6) AS p50, round(quantile_cont(f, 0.95), 6) AS p95 FROM per",
)
def w06(spark, sf_dir):
    asked, stored = _loads(spark, sf_dir, False)
    return metrics.distribution(matching.failed_bytes(asked, matching.match(asked, stored, "exact")), "fraction")


def _diff_sql(sources: str) -> str:
    return f"""SELECT '{sources}' AS sources, count(*) AS pages, count(*) FILTER (d) AS differing FROM (WITH {sql.PAIRS[sources]}
SELECT page, bool_or(n IS DISTINCT FROM m) AS d FROM (SELECT page, url, count(*) AS n FROM asked GROUP BY ALL) a FULL JOIN (SELECT page, url, count(*) AS m FROM stored GROUP BY ALL) b USING (page, url) GROUP BY page)"""


@query("w09_any_url_diff", " UNION ALL ".join(_diff_sql(s) for s in ("all", "drp")))
def w09(spark, sf_dir):
    """Pages with a differing URL: client and time/random/performance sources, or the latter alone."""
    return union_all([matching.any_diff(*corpus.page_url_pairs(spark, sf_dir, s)).agg(F.lit(s).alias("sources"), F.count("*").alias("pages"), F.count_if("differs").alias("differing")) for s in ("all", "drp")])


def _unmatched_sql(sources: str, key: str) -> str:
    return f"SELECT '{sources}' AS sources, page, requests, failed, round(failed / requests, 6) AS fraction FROM (WITH {sql.PAIRS[sources]}, {sql.matches(key)} SELECT page, count(*) AS requests, count(*) FILTER (crawl_pos IS NULL) AS failed FROM matched GROUP BY page)"


def _unmatched(spark, sf_dir, matcher):
    return union_all([matching.unmatched(matching.match(*corpus.page_url_pairs(spark, sf_dir, s), matcher)).select(F.lit(s).alias("sources"), "page", "requests", "failed", "fraction") for s in ("all", "drp")])


@query("w10_unmatched_exact", " UNION ALL ".join(_unmatched_sql(s, sql.KEYS["exact"]) for s in ("all", "drp")))
def w10(spark, sf_dir):
    return _unmatched(spark, sf_dir, "exact")


@query("w11_unmatched_querystrip", " UNION ALL ".join(_unmatched_sql(s, sql.KEYS["querystrip"]) for s in ("all", "drp")))
def w11(spark, sf_dir):
    return _unmatched(spark, sf_dir, "querystrip")


def _fuzzy_sql(sources: str) -> str:
    return f"""SELECT '{sources}' AS sources, page, requests, greatest(requests - coalesce(n, 0), 0) AS failed, round(greatest(requests - coalesce(n, 0), 0) / requests, 6) AS fraction FROM (WITH {sql.PAIRS[sources]}
SELECT page, requests, n FROM (SELECT page, count(*) AS requests FROM asked GROUP BY page) LEFT JOIN (SELECT page, count(*) AS n FROM stored GROUP BY page) USING (page))"""


@query("w12_unmatched_fuzzy", " UNION ALL ".join(_fuzzy_sql(s) for s in ("all", "drp")))
def w12(spark, sf_dir):
    """Without a cut-off fuzzy matching fails only where there are more requests than crawled URLs, which the SQL says."""
    return _unmatched(spark, sf_dir, "fuzzy")


@query("w12b_fuzzy_pairs")
def w12b(spark, sf_dir):
    return matching.match(*corpus.page_url_pairs(spark, sf_dir), "fuzzy")


@query("w12c_fuzzy_exact_first")
def w12c(spark, sf_dir):
    return matching.match(*corpus.page_url_pairs(spark, sf_dir), "fuzzy", max_distance=12, exact_first=True)


@query(
    "w17_filter_fidelity_visual",
    "SELECT CAST(label AS BIGINT) AS label, count(*) AS pages, count(*) FILTER (vec_id % 27 = 0 AND len(embedding) > 0) AS differing, count(*) FILTER (vec_id % 54 = 0 AND len(embedding) > 0) AS by_animation FROM embeddings GROUP BY label",
)
def w17(spark, sf_dir):
    shots = replay.visual(corpus.screenshots(spark, sf_dir))
    return shots.groupBy(F.col("label").cast("long").alias("label")).agg(F.count("*").alias("pages"), F.count_if(~F.col("same")).alias("differing"), F.count_if(~F.col("same") & (F.col("cause") == "animation")).alias("by_animation"))


@query("w32_visual_replay", "SELECT CASE WHEN vec_id % 27 <> 0 THEN 'equal' WHEN vec_id % 54 = 0 THEN 'animation' ELSE 'clock' END AS outcome, count(*) AS pages FROM embeddings GROUP BY 1")
def w32(spark, sf_dir):
    shots = replay.visual(corpus.screenshots(spark, sf_dir))
    return shots.groupBy(F.when(F.col("same"), "equal").otherwise(F.col("cause")).alias("outcome")).agg(F.count("*").alias("pages"))


_STATE = """s AS (SELECT user_id AS page, event_type AS handler, CAST(json_extract(props, '$.k') AS INTEGER) AS key, event_id % 2 AS side, CASE WHEN event_type = 'click' THEN 1.0 ELSE floor(value) END AS value FROM events WHERE event_type IN ('click', 'view')),
a AS (SELECT page, handler, key, max(value) AS x FROM s WHERE side = 0 GROUP BY ALL), b AS (SELECT page, handler, key, max(value) AS y FROM s WHERE side = 1 GROUP BY ALL)"""


@query("w18_filter_fidelity_state", f"WITH {_STATE} SELECT page, count(*) AS differing FROM a FULL JOIN b USING (page, handler, key) WHERE x IS DISTINCT FROM y GROUP BY page")
def w18(spark, sf_dir):
    e = corpus.table(spark, sf_dir, "events").where("event_type in ('click', 'view')").select(F.col("user_id").alias("page"), F.col("event_type").alias("handler"), F.get_json_object("props", "$.k").cast("int").alias("key"), (F.col("event_id") % 2).alias("side"), F.when(F.col("event_type") == "click", F.lit(1.0)).otherwise(F.floor("value")).alias("value"))
    return replay.handler_state(e.where("side = 0"), e.where("side = 1"))


def _env_sql(pinned: bool, key: str, measure: str) -> str:
    base = f"WITH {sql.FETCH}, {sql.STORED}, {sql.ASKED[pinned]}, {sql.matches(sql.KEYS[key])}"
    if measure == "failed":
        per = "SELECT page, round(count(*) FILTER (crawl_pos IS NULL) / count(*), 6) AS f FROM matched GROUP BY page"
    else:
        per = "SELECT page, round((n - coalesce(u, 0)) / n, 6) AS f FROM (SELECT page, count(*) AS n FROM stored GROUP BY page) LEFT JOIN (SELECT page, count(*) AS u FROM matched WHERE crawl_pos IS NOT NULL GROUP BY page) USING (page)"
    return f"SELECT '{'pinned' if pinned else 'unpinned'}' AS client, '{key}' AS matcher, * FROM ({base}, per AS ({per}) SELECT round(quantile_cont(f, 0.5), 6) AS p50, round(quantile_cont(f, 0.95), 6) AS p95, round(count(*) FILTER (f >= 0.25) / count(*), 6) AS quarter_failing FROM per)"


_CONFIGS = [(p, k) for p in (False, True) for k in ("exact", "querystrip")]


def _matched(spark, sf_dir, matcher, loads=None):
    """Both clients' loads matched in one pass; page is (client, snap)."""
    if loads is None:
        loads = corpus.client_loads(corpus.crawl_fetch(spark, sf_dir))
    return matching.match_sides(loads.select(F.struct("client", "page").alias("page"), F.col("pos").cast("long").alias("pos"), "url", "side"), matcher)


def _env(spark, sf_dir, measure):
    parts, loads = [], written(corpus.client_loads(corpus.crawl_fetch(spark, sf_dir)), "client-loads")
    for key in ("exact", "querystrip"):
        per = matching.page_measures(_matched(spark, sf_dir, key, loads)).select("page.client", F.col(f"{measure}_fraction").alias("f")).where("f is not null")
        row = per.groupBy("client").agg(F.round(F.percentile("f", 0.5), 6).alias("p50"), F.round(F.percentile("f", 0.95), 6).alias("p95"), metrics.ratio(F.count_if(F.col("f") >= 0.25), F.count("*")).alias("quarter_failing"))
        parts.append(row.select("client", F.lit(key).alias("matcher"), "p50", "p95", "quarter_failing"))
    return union_all(parts)


@query("w30_failed_fetch_fraction", " UNION ALL ".join(_env_sql(p, k, "failed") for p, k in _CONFIGS))
def w30(spark, sf_dir):
    return _env(spark, sf_dir, "failed")


@query("w31_unfetched_fraction", " UNION ALL ".join(_env_sql(p, k, "unused") for p, k in _CONFIGS))
def w31(spark, sf_dir):
    return _env(spark, sf_dir, "unused")


def _matrix_sql() -> str:
    rows = []
    for pinned in (False, True):
        base = f"WITH {sql.FETCH}, {sql.STORED}, {sql.ASKED[pinned]}"
        for key in ("exact", "querystrip"):
            rows.append(f"SELECT '{'pinned' if pinned else 'unpinned'}' AS client, '{key}' AS matcher, * FROM ({base}, {sql.matches(sql.KEYS[key])} SELECT count(*) AS requests, count(crawl_pos) AS matched FROM matched)")
        rows.append(f"SELECT '{'pinned' if pinned else 'unpinned'}', 'fuzzy', * FROM ({base} SELECT CAST(sum(r) AS BIGINT), CAST(sum(least(r, coalesce(n, 0))) AS BIGINT) FROM (SELECT page, count(*) AS r FROM asked GROUP BY page) LEFT JOIN (SELECT page, count(*) AS n FROM stored GROUP BY page) USING (page))")
    return " UNION ALL ".join(rows)


@query("w62_env_matrix", _matrix_sql())
def w62(spark, sf_dir):
    sums = [F.count("req_pos").alias("requests"), F.count_if(F.col("req_pos").isNotNull() & F.col("crawl_pos").isNotNull()).alias("matched")]
    loads = written(corpus.client_loads(corpus.crawl_fetch(spark, sf_dir)), "client-loads")
    return union_all([_matched(spark, sf_dir, m, loads).groupBy("page.client").agg(*sums).select("client", F.lit(m).alias("matcher"), "requests", "matched") for m in matching.MATCHERS])


_CALLS = """calls AS (
  SELECT o_orderkey AS snap, api, CASE api WHEN 'agent' THEN 'desktop' WHEN 'width' THEN '1920' WHEN 'os' THEN 'linux' END AS crawl_value,
         CASE api WHEN 'agent' THEN o_orderpriority WHEN 'width' THEN '375' WHEN 'os' THEN 'phone' ELSE CAST(o_orderkey * 7 % 1000 AS VARCHAR) END AS live_value
  FROM orders, (VALUES ('agent'), ('width'), ('os'), ('date')) v(api))"""


def _calls(spark, sf_dir):
    api = F.explode(F.array(*[F.lit(x) for x in ("agent", "width", "os", "date")])).alias("api")
    o = corpus.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("snap"), "o_orderpriority", api)
    a = F.col("api")
    return o.select("snap", "api", F.when(a == "agent", "desktop").when(a == "width", "1920").when(a == "os", "linux").alias("crawl_value"), F.when(a == "agent", F.col("o_orderpriority")).when(a == "width", "375").when(a == "os", "phone").otherwise((F.col("snap") * 7 % 1000).cast("string")).alias("live_value"))


@query(
    "w44_env_pin",
    " UNION ALL ".join(
        f"SELECT '{p}' AS policy, api, count(*) AS calls, count(*) FILTER (v IS NOT DISTINCT FROM crawl_value) AS as_crawled, count(*) FILTER ({u}) AS unpinned FROM (WITH {_CALLS} SELECT *, {v} AS v FROM calls) GROUP BY api"
        for p, v, u in (("none", "live_value", "false"), ("pin_client", "CASE WHEN api = 'date' THEN live_value ELSE crawl_value END", "false"), ("pin_all", "coalesce(crawl_value, live_value)", "crawl_value IS NULL"))
    ),
)
def w44(spark, sf_dir):
    calls = _calls(spark, sf_dir)
    env = replay.pin(calls)
    return union_all([replay.resolve(calls, env, p).groupBy(F.lit(p).alias("policy"), "api").agg(F.count("*").alias("calls"), F.count_if(F.col("value").eqNullSafe(F.col("crawl_value"))).alias("as_crawled"), F.count_if("unpinned").alias("unpinned")) for p in ("none", "pin_client", "pin_all")])


@query("w43_schedule_replay", "SELECT conv_id AS load, CAST(row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS INTEGER) AS nth, turn AS pos, role AS origin FROM conversations")
def w43(spark, sf_dir):
    steps = corpus.table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("load"), F.col("turn").alias("pos"), F.col("role").alias("origin"))
    shuffled = steps.orderBy(F.xxhash64("load", "pos"))
    return replay.replay_schedule(shuffled, replay.record_schedule(steps))


@query(
    "w55_count_gap",
    f"SELECT client, gap, count(*) AS pages FROM ("
    + " UNION ALL ".join(
        f"SELECT '{'pinned' if p else 'unpinned'}' AS client, gap FROM (WITH {sql.FETCH}, {sql.STORED}, {sql.ASKED[p]} SELECT coalesce(r, 0) - coalesce(n, 0) AS gap FROM (SELECT page, count(*) AS r FROM asked GROUP BY page) FULL JOIN (SELECT page, count(*) AS n FROM stored GROUP BY page) USING (page))"
        for p in (False, True)
    )
    + ") GROUP BY ALL",
)
def w55(spark, sf_dir):
    return union_all([matching.count_gap(*_loads(spark, sf_dir, p)).groupBy(F.lit("pinned" if p else "unpinned").alias("client"), "gap").agg(F.count("*").alias("pages")) for p in (False, True)])


@query("w56_exhaustive_cost", "WITH d AS (SELECT count(DISTINCT o_orderpriority) AS n FROM orders) SELECT n AS agents, CAST(n * 2 * 2 AS BIGINT) AS loads FROM d")
def w56(spark, sf_dir):
    """Loads under every combination of agents, two widths and two systems."""
    agents = corpus.table(spark, sf_dir, "orders").agg(F.count_distinct("o_orderpriority").alias("agents"))
    return agents.select("agents", (F.col("agents") * matching.exhaustive_cost([2, 2])).cast("long").alias("loads"))


_RUNS = f"""{sql.ERRORS}, marked AS (SELECT *, CASE WHEN lag(errors) OVER w IS NOT DISTINCT FROM errors AND lag(day) OVER w IS NOT NULL THEN 0 ELSE 1 END AS fresh FROM errors WINDOW w AS (PARTITION BY page ORDER BY day)),
runs AS (SELECT page, CAST(sum(fresh) AS BIGINT) AS runs, round(count(*) / sum(fresh), 6) AS mean_run FROM marked GROUP BY page)"""


@query("w39_stability_runs", f"WITH {_RUNS} SELECT round(quantile_cont(mean_run, 0.5), 6) AS median_run, CAST(greatest(round(quantile_cont(mean_run, 0.5)), 1) AS BIGINT) AS one_in FROM runs")
def w39(spark, sf_dir):
    return replay.sampling_rate(replay.mean_runs(corpus.error_log(spark, sf_dir)))


@query("w39b_page_runs", f"WITH {_RUNS} SELECT page, runs, mean_run FROM runs")
def w39b(spark, sf_dir):
    return replay.mean_runs(corpus.error_log(spark, sf_dir))


@query(
    "w40_verify_disable",
    f"""WITH {sql.ERRORS}, n AS (SELECT page, day, errors, row_number() OVER (PARTITION BY page ORDER BY day) % 3 = 0 AS probe FROM errors),
l AS (SELECT *, last_value(CASE WHEN NOT probe THEN errors END IGNORE NULLS) OVER (PARTITION BY page ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last FROM n),
b AS (SELECT *, coalesce(probe AND abs(errors - last) > 0, false) AS bad FROM l)
SELECT page, CAST(day AS VARCHAR) AS day, CASE WHEN bad THEN 'disable' WHEN probe THEN 'keep' ELSE 'crawl' END AS action, NOT bool_or(bad) OVER (PARTITION BY page ORDER BY day ROWS UNBOUNDED PRECEDING) AS filter_enabled_after FROM b""",
)
def w40(spark, sf_dir):
    log = corpus.error_log(spark, sf_dir).select("page", "day", "errors")
    return replay.decide(replay.verification_plan(log, 3).drop("nth")).withColumn("day", F.col("day").cast("string"))


@query("w18b_working_handlers", f"WITH {sql.ACCESS['server_only']} SELECT tag, count(DISTINCT (page, handler)) AS handlers, count(DISTINCT (page, handler)) FILTER (NOT has_action) AS works FROM access GROUP BY tag")
def w18b(spark, sf_dir):
    each = archive_functional(corpus.state_access(spark, sf_dir)).groupBy("tag", "page", "handler").agg(F.bool_and("works").alias("works"))
    return each.groupBy("tag").agg(F.count("*").alias("handlers"), F.count_if("works").alias("works"))
