"""Crawl cost experiments and corpus sampling."""

from __future__ import annotations

from pyspark.sql import functions as F

from leanarchive.operators import crawlcost, metrics
from leanarchive.plans import sql
from leanarchive.plans.registry import ORACLES, QUERIES, query
from leanarchive.plans.storage import fetches
from leanarchive.sources import corpus


@query("w34_throughput", "SELECT CAST(day AS VARCHAR) AS day, count(*) AS pages, round(count(*) / 86400, 9) AS per_second FROM (SELECT CAST(ts AS DATE) AS day FROM events) GROUP BY day")
def w34(spark, sf_dir):
    e = corpus.table(spark, sf_dir, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    return crawlcost.throughput(e).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "pages", "per_second")


_TECH = "CASE event_type WHEN 'view' THEN 'filter' WHEN 'click' THEN 'inject' WHEN 'signup' THEN 'track' WHEN 'purchase' THEN 'fire' END"


def _latency(spark, sf_dir):
    return corpus.table(spark, sf_dir, "events").where("event_type <> 'error'").select(F.expr(_TECH).alias("technique"), F.col("value").alias("ms"))


@query("w35_technique_latency", f"SELECT {_TECH} AS technique, count(*) AS n, round(quantile_cont(value, 0.1), 6) AS p10, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.9), 6) AS p90 FROM events WHERE event_type <> 'error' GROUP BY 1")
def w35(spark, sf_dir):
    return crawlcost.breakdown(_latency(spark, sf_dir))


@query("w57_capture_inflation", "SELECT round(quantile_cont(x, 0.5), 6) AS p50, round(quantile_cont(x, 0.99), 6) AS p99 FROM (SELECT (value * (CASE WHEN event_id % 50 = 0 THEN 6 ELSE 2 END)) / nullif(value, 0) AS x FROM events)")
def w57(spark, sf_dir):
    """Latency pairs with and without closure capture: twice the time, six times in the tail."""
    factor = F.when(F.col("event_id") % 50 == 0, crawlcost.CAPTURE_TAIL).otherwise(crawlcost.CAPTURE_MEDIAN)
    return crawlcost.inflation(corpus.table(spark, sf_dir, "events").select(F.col("value").alias("without"), (F.col("value") * factor).alias("with")))


@query(
    "w37_server_estimate",
    "WITH r AS (SELECT 32 / round(avg(value), 6) AS rate FROM events) SELECT crawler, CAST(ceil(round(5000 / (rate * gain), 9)) AS INTEGER) AS servers FROM r, (VALUES ('fast', 1.0::DOUBLE), ('slow', 0.8::DOUBLE), ('lean', 1.39::DOUBLE)) v(crawler, gain)",
)
def w37(spark, sf_dir):
    """Servers for the global crawl rate with each crawler, by the seconds that a logged load takes one of a server's cores with the fast one."""
    rate = corpus.table(spark, sf_dir, "events").agg(crawlcost.measured(F.avg("value")).alias("rate"))
    gains = F.create_map(*[F.lit(x) for pair in crawlcost.GAINS.items() for x in pair])
    return rate.select("rate", F.explode(gains).alias("crawler", "gain")).select("crawler", crawlcost.servers_for(F.col("rate") * F.col("gain")).alias("servers"))


def w38(spark, sf_dir):
    """Petabytes that an archive would save at the reduction measured here."""
    total = QUERIES["w25_storage_total"](spark, sf_dir)
    whole = total.agg(F.max(F.when(F.col("config") == "incumbent", F.col("js_bytes") + F.col("other_bytes"))).alias("before"), F.max(F.when(F.col("config") == "lean", F.col("js_bytes") + F.col("other_bytes"))).alias("after"))
    return whole.select("before", "after", F.round(metrics.extrapolate(F.col("before") - F.col("after"), F.col("before")).cast("double"), 3).alias("saved_pb"))


query("w38_fleet_estimate", f"WITH t AS ({ORACLES['w25_storage_total']}), w AS (SELECT max(js_bytes + other_bytes) FILTER (config = 'incumbent') AS before, max(js_bytes + other_bytes) FILTER (config = 'lean') AS after FROM t) SELECT before, after, round(CAST(88.2 * round((before - after) / before, 6) AS DOUBLE), 3) AS saved_pb FROM w")(w38)


@query(
    "w50_stratified_corpus",
    """WITH s AS (SELECT n_nationkey AS site, n_nationkey % 3 AS stratum FROM nation), c AS (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY md5('1:' || site), site) AS nth FROM s),
p AS (SELECT c_custkey AS page, c_nationkey AS site, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS nth FROM customer WHERE c_nationkey IN (SELECT site FROM c WHERE nth <= 4)),
o AS (SELECT o_orderkey AS snap, p.page, p.site, p.nth = 1 AS landing, row_number() OVER (PARTITION BY p.site ORDER BY o_orderdate DESC, o_orderkey DESC) AS k FROM orders JOIN p ON o_custkey = p.page WHERE p.nth <= 10)
SELECT o.site, c.stratum, o.snap, o.page, landing FROM o JOIN c USING (site) WHERE k <= 50""",
)
def w50(spark, sf_dir):
    sites = corpus.table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("site"), (F.col("n_nationkey") % 3).alias("stratum"))
    pages = corpus.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("page"), F.col("c_nationkey").alias("site"))
    snaps = corpus.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("snap"), F.col("o_custkey").alias("page"), F.col("o_orderdate").alias("crawl_ts"))
    return corpus.sample_corpus(sites, pages, snaps, 4, 9, 50).select("site", "stratum", "snap", "page", "landing")


@query(
    "w58_records_vs_load",
    f"""WITH {sql.FETCH}, {sql.FILES}, {sql.WHOLE}, {sql.packed('whole')}, r AS (SELECT snap, count(*) AS records FROM (SELECT DISTINCT snap, url, hash FROM fetched) GROUP BY snap)
SELECT count(*) AS loads, round(corr(ms, records), 6) AS correlation, round(regr_slope(ms, records), 6) AS slope FROM (SELECT records, records * 12 + snap % 10 AS ms FROM r)""",
)
def w58(spark, sf_dir):
    """Load time against records read: modelled as 12 ms a record and a little noise."""
    r = fetches(spark, sf_dir).select("snap", "url", "hash").distinct().groupBy("snap").agg(F.count("*").alias("records"))
    m = r.withColumn("ms", F.col("records") * 12 + F.col("snap") % 10)
    return m.agg(F.count("*").alias("loads"), F.round(F.corr("ms", "records"), 6).alias("correlation"), F.round(F.regr_slope("ms", "records"), 6).alias("slope"))


@query("w64_thin_client", "SELECT event_type, round(avg(value), 6) AS seconds, CAST(ceil(round(5000 * round(avg(value), 6) / 32, 9)) AS INTEGER) AS servers FROM events GROUP BY event_type")
def w64(spark, sf_dir):
    """Servers that an archive would need to run its users' page loads for them, by the seconds a load takes (values of each event type)."""
    seconds = corpus.table(spark, sf_dir, "events").groupBy("event_type").agg(F.round(F.avg("value"), 6).alias("seconds"))
    return seconds.withColumn("servers", crawlcost.thin_clients(F.lit(crawlcost.TARGET_PAGES_PER_SECOND), F.col("seconds")))
