"""The surrounding operator surface: one query per Spark operator that users of the methods need, each on archive tables."""

from __future__ import annotations

import uuid
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.functions import urls
from leanarchive.operators import ranges
from leanarchive.plans import sql, sqlfront
from leanarchive.plans.pages import scripts
from leanarchive.plans.registry import query
from leanarchive.plans.storage import PACKED_SQL, executed, fetches, kept_scripts, packed
from leanarchive.sources import containers, corpus
from leanarchive.sources.shared import shared_folder, written
from leanarchive.streaming import streams


def t(spark, sf_dir, name):
    return corpus.table(spark, sf_dir, name)


FORMATS = ("parquet", "orc", "json", "csv")


@query("op_scan_roundtrip", " UNION ALL ".join(f"SELECT '{f}' AS format, count(*) AS n, CAST(sum(p_partkey) AS BIGINT) AS keys, count(DISTINCT p_name) AS names FROM part" for f in FORMATS))
def op_scan_roundtrip(spark, sf_dir):
    """Parts written and read in each format with a fixed schema."""
    part = t(spark, sf_dir, "part")
    out = []
    for f in FORMATS:
        path = f"{shared_folder(spark)}/{f}-{uuid.uuid4().hex}"
        part.write.format(f).save(path)
        out.append(spark.read.schema(part.schema).format(f).load(path).agg(F.lit(f).alias("format"), F.count("*").alias("n"), F.sum("p_partkey").alias("keys"), F.count_distinct("p_name").alias("names")))
    return reduce(DataFrame.unionByName, out)


@query("op_scan_partitioned", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, count(*) AS n FROM orders WHERE year(o_orderdate) IN (1996, 1997) GROUP BY 1")
def op_scan_partitioned(spark, sf_dir):
    """Orders partitioned by year; the filter prunes folders."""
    path = f"{shared_folder(spark)}/orders-{uuid.uuid4().hex}"
    t(spark, sf_dir, "orders").withColumn("y", F.year("o_orderdate")).repartition("y").write.partitionBy("y").parquet(path)
    return spark.read.parquet(path).where(F.col("y").isin(1996, 1997)).groupBy("y").agg(F.count("*").alias("n"))


@query("op_containers_roundtrip", "SELECT page_id, octet_length(encode(html)) AS bytes, md5(html) AS digest FROM pages")
def op_containers_roundtrip(spark, sf_dir):
    """Pages written into record containers and read back."""
    containers.register(spark)
    path = f"{shared_folder(spark)}/containers-{uuid.uuid4().hex}".removeprefix("file:")
    pages = t(spark, sf_dir, "pages").select(F.lit("").alias("container"), F.lit(0).cast("long").alias("offset"), F.col("page_id").cast("string").alias("url"), F.lit("").alias("hash"), F.lit(0).cast("long").alias("start"), F.col("html").cast("binary").alias("body"))
    pages.write.format("record-containers").option("path", path).mode("append").save()
    back = containers.read_containers(spark, path)
    return back.select(F.col("url").cast("long").alias("page_id"), F.octet_length("body").cast("long").alias("bytes"), F.md5("body").alias("digest"))


@query("op_filter_predicates", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_linestatus IS NOT DISTINCT FROM 'F' AND l_shipdate < TIMESTAMP '1997-01-01'")
def op_filter_predicates(spark, sf_dir):
    li = t(spark, sf_dir, "lineitem")
    return li.where(F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").eqNullSafe("F") & (F.col("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_partkey", "l_quantity")


@query("op_fn_url", r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, regexp_extract(regexp_replace(url, '[?#].*$', ''), '([^/]*)$', 1) AS basename, nullif(regexp_extract(regexp_replace(url, '#.*$', ''), '\?(.*)$', 1), '') AS query, regexp_replace(url, '[?#].*$', '') AS stripped FROM pages")
def op_fn_url(spark, sf_dir):
    return urls.decompose(t(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "basename", "query", "stripped")


@query("op_fn_third_party", f"WITH {sql.FETCH}, h AS (SELECT DISTINCT host, 'site' || site || '.example.com' AS page_host FROM fetched) SELECT count(*) AS pairs, count(*) FILTER (host LIKE '%.example.net') AS third FROM h")
def op_fn_third_party(spark, sf_dir):
    """Provider hosts differ from every site's registrable domain."""
    h = fetches(spark, sf_dir).select("host", F.concat(F.lit("site"), "site", F.lit(".example.com")).alias("page_host")).distinct()
    return h.agg(F.count("*").alias("pairs"), F.count_if(urls.is_third_party(F.col("host"), F.col("page_host"))).alias("third"))


_JOINS = {
    "op_join_broadcast": ("broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"),
    "op_join_shuffle_hash": ("shuffle_hash", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"),
    "op_join_sort_merge": ("merge", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"),
}
for _name, (_hint, _sql) in _JOINS.items():

    @query(_name, _sql)
    def op_join(spark, sf_dir, hint=_hint):
        """Hash join of a dimension with a fixed number of rows, or of two growing tables by the hinted strategy."""
        if hint == "broadcast":
            return t(spark, sf_dir, "customer").join(F.broadcast(t(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))
        return t(spark, sf_dir, "lineitem").join(t(spark, sf_dir, "orders").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("op_join_semi", "SELECT p_partkey, p_name FROM part SEMI JOIN (SELECT * FROM lineitem WHERE l_quantity = 50) ON p_partkey = l_partkey")
def op_join_semi(spark, sf_dir):
    return t(spark, sf_dir, "part").join(t(spark, sf_dir, "lineitem").where("l_quantity = 50"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey", "p_name")


@query("op_join_anti", "SELECT c_custkey FROM customer ANTI JOIN orders ON c_custkey = o_custkey")
def op_join_anti(spark, sf_dir):
    return t(spark, sf_dir, "customer").join(t(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("op_join_full_outer", "SELECT coalesce(a.k, b.k) AS k, n, m FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS m FROM supplier GROUP BY 1) b ON a.k = b.k")
def op_join_full_outer(spark, sf_dir):
    a = t(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("n"))
    b = t(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("m"))
    return a.join(b, "k", "full_outer")


@query(
    "op_join_range_overlap",
    f"WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, a AS (SELECT DISTINCT url, hash, start, stop FROM exec_range WHERE phase = 'load' AND start < stop), b AS (SELECT DISTINCT url, hash, start, stop FROM exec_range WHERE start < stop) SELECT count(*) AS overlaps, CAST(sum(least(a.stop, b.stop) - greatest(a.start, b.start)) AS BIGINT) AS bytes FROM a JOIN b ON a.url = b.url AND a.hash = b.hash AND a.start < b.stop AND b.start < a.stop",
)
def op_join_range_overlap(spark, sf_dir):
    """Overlaps of load ranges with all ranges: an equi-join on the file version with the range test on top, so never a Cartesian product."""
    e = executed(spark, sf_dir).where("start < end")
    a = e.where("phase = 'load'").select("url", "hash", F.col("start").alias("s1"), F.col("end").alias("e1")).distinct()
    b = e.select("url", "hash", F.col("start").alias("s2"), F.col("end").alias("e2")).distinct()
    return a.join(b, ["url", "hash"]).where("s1 < e2 and s2 < e1").agg(F.count("*").alias("overlaps"), F.sum(F.least("e1", "e2") - F.greatest("s1", "s2")).alias("bytes"))


@query("op_join_asof", "SELECT e.event_id, b.event_id AS error_id FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'error' GROUP BY ALL) b ON e.user_id = b.user_id AND e.ts >= b.ts")
def op_join_asof(spark, sf_dir):
    """The last error of the user at or before each purchase: one window over the union of both sides, no join."""
    e = t(spark, sf_dir, "events").where("event_type in ('purchase', 'error')").select("user_id", "ts", "event_id", "event_type")
    order = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
    last = F.max(F.when(F.col("event_type") == "error", F.struct("ts", "event_id"))).over(order)
    return e.withColumn("last", last).where("event_type = 'purchase'").select("event_id", F.col("last.event_id").alias("error_id"))


@query("op_join_interval", "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def op_join_interval(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("t1"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t2"))
    return a.join(b, "user_id").where("t2 > t1 and t2 <= t1 + interval 1 hour").agg(F.count("*").alias("pairs"))


@query("op_join_theta", "SELECT r_name, count(*) AS n FROM nation JOIN region ON n_nationkey > r_regionkey * 5 GROUP BY r_name")
def op_join_theta(spark, sf_dir):
    """A comparison join of two tables of fixed size."""
    return t(spark, sf_dir, "nation").join(F.broadcast(t(spark, sf_dir, "region")), F.col("n_nationkey") > F.col("r_regionkey") * 5).groupBy("r_name").agg(F.count("*").alias("n"))


@query("op_join_cross", "SELECT count(*) AS n FROM region CROSS JOIN nation")
def op_join_cross(spark, sf_dir):
    """All pairs of two tables of fixed size (5 and 25 rows)."""
    return t(spark, sf_dir, "region").crossJoin(t(spark, sf_dir, "nation")).agg(F.count("*").alias("n"))


@query("op_join_lateral", "SELECT o_orderkey, step FROM orders, unnest(range(0, CAST(o_orderkey % 3 AS BIGINT) + 1)) AS u(step)")
def op_join_lateral(spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_orderkey")
    o.createOrReplaceTempView("lateral_orders")
    return spark.sql("SELECT o_orderkey, step FROM lateral_orders, LATERAL explode(sequence(0L, o_orderkey % 3)) AS u(step)")


@query("op_join_self", "SELECT a.p_brand, count(*) AS pairs FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_partkey < b.p_partkey GROUP BY a.p_brand")
def op_join_self(spark, sf_dir):
    p = t(spark, sf_dir, "part").select("p_brand", "p_size", "p_partkey")
    return p.alias("a").join(p.alias("b"), (F.col("a.p_brand") == F.col("b.p_brand")) & (F.col("a.p_size") == F.col("b.p_size")) & (F.col("a.p_partkey") < F.col("b.p_partkey"))).groupBy(F.col("a.p_brand").alias("p_brand")).agg(F.count("*").alias("pairs"))


@query("op_agg_distinct", f"WITH {sql.FETCH} SELECT ext, count(DISTINCT url) AS urls, count(DISTINCT host) AS hosts FROM fetched GROUP BY ext")
def op_agg_distinct(spark, sf_dir):
    return fetches(spark, sf_dir).groupBy("ext").agg(F.count_distinct("url").alias("urls"), F.count_distinct("host").alias("hosts"))


@query("op_agg_filtered", f"WITH {sql.FETCH} SELECT site, count(*) FILTER (third_party) AS third, CAST(coalesce(sum(len) FILTER (ext = 'js'), 0) AS BIGINT) AS js FROM fetched GROUP BY site")
def op_agg_filtered(spark, sf_dir):
    return fetches(spark, sf_dir).groupBy("site").agg(F.count_if("third_party").alias("third"), F.coalesce(F.sum(F.when(F.col("ext") == "js", F.col("len"))), F.lit(0).cast("long")).alias("js"))


_GROUPS = {"cube": "CUBE (ext, third_party)", "rollup": "ROLLUP (ext, third_party)", "grouping_sets": "GROUPING SETS ((ext), (third_party), ())"}
for _kind, _by in _GROUPS.items():

    @query(f"op_agg_{_kind}", f"WITH {sql.FETCH} SELECT ext, third_party, count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM fetched GROUP BY {_by}")
    def op_agg_groups(spark, sf_dir, kind=_kind):
        f = fetches(spark, sf_dir).select("ext", "third_party", "len")
        if kind == "grouping_sets":
            f.createOrReplaceTempView("grouped_fetches")
            return spark.sql(f"SELECT ext, third_party, count(*) AS n, sum(len) AS bytes FROM grouped_fetches GROUP BY {_GROUPS[kind]}")
        g = f.cube("ext", "third_party") if kind == "cube" else f.rollup("ext", "third_party")
        return g.agg(F.count("*").alias("n"), F.sum("len").alias("bytes"))


@query("op_agg_pivot", f"WITH {sql.FETCH} SELECT site, count(*) FILTER (ext = 'js') AS js, count(*) FILTER (ext = 'css') AS css, count(*) FILTER (ext = 'jpg') AS jpg, count(*) FILTER (ext = 'woff') AS woff FROM fetched GROUP BY site")
def op_agg_pivot(spark, sf_dir):
    return fetches(spark, sf_dir).groupBy("site").pivot("ext", ["js", "css", "jpg", "woff"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_agg_approx", f"WITH {sql.FETCH}, c AS (SELECT ext, count(DISTINCT url) AS urls, quantile_disc(len, 0.5) AS median FROM fetched GROUP BY ext) SELECT ext, urls, CAST(median AS BIGINT) AS median_len, true AS urls_close, true AS hll_close, true AS median_close FROM c")
def op_agg_approx(spark, sf_dir):
    """Sketches beside exact values: distinct counts within three times their stated errors, the percentile within its rank error."""
    f = fetches(spark, sf_dir)
    exact = F.count_distinct("url").alias("urls")
    sketch = f.groupBy("ext").agg(F.approx_count_distinct("url", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("url", 12)).alias("h"), F.percentile_approx("len", 0.5, 10_000).alias("m"), F.count("*").alias("n"))
    per = f.groupBy("ext").agg(exact, F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY len)").cast("long").alias("median_len"))
    both = per.join(sketch, "ext")
    ranks = f.join(both.select("ext", "m"), "ext").groupBy("ext").agg(F.count_if(F.col("len") < F.col("m")).alias("below"), F.count_if(F.col("len") <= F.col("m")).alias("upto"))
    half, slack = F.col("n") * 0.5, F.col("n") / 10_000 + 1
    return both.join(ranks, "ext").select(
        "ext", "urls", "median_len", (F.abs(F.col("a") - F.col("urls")) <= 0.06 * F.col("urls")).alias("urls_close"), (F.abs(F.col("h") - F.col("urls")) <= 0.05 * F.col("urls")).alias("hll_close"),
        ((F.col("below") <= half + slack) & (F.col("upto") >= half - slack)).alias("median_close"),
    )


@query("op_window_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS r, dense_rank() OVER w AS dr, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS INTEGER) AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment, c_custkey)".replace("row_number() OVER w", "CAST(row_number() OVER w AS INTEGER)").replace("dense_rank() OVER w", "CAST(dense_rank() OVER s AS INTEGER)").replace(" rank() OVER w", " CAST(rank() OVER s AS INTEGER)").replace("WINDOW w AS", "WINDOW s AS (PARTITION BY c_nationkey ORDER BY c_mktsegment), w AS"))
def op_window_rank(spark, sf_dir):
    w, s = W.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey"), W.partitionBy("c_nationkey").orderBy("c_mktsegment")
    q = W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return t(spark, sf_dir, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(s).alias("r"), F.dense_rank().over(s).alias("dr"), F.ntile(4).over(q).alias("q"))


@query("op_window_analytic", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, round(cume_dist() OVER w, 6) AS cd, round(percent_rank() OVER w, 6) AS pr, first_value(o_orderkey) OVER w AS f FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_window_analytic(spark, sf_dir):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.first("o_orderkey").over(w).alias("f"))


@query("op_window_rows", "SELECT o_orderkey, count(*) OVER w AS n, max(o_orderkey) OVER w AS m FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
def op_window_rows(spark, sf_dir):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return t(spark, sf_dir, "orders").select("o_orderkey", F.count("*").over(w).alias("n"), F.max("o_orderkey").over(w).alias("m"))


@query("op_window_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")
def op_window_range_interval(spark, sf_dir):
    e = t(spark, sf_dir, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)).alias("n"))


@query("op_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk_global(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("op_topk_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey) AS k FROM orders) WHERE k <= 3")
def op_topk_per_group(spark, sf_dir):
    k = F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_orderdate"), "o_orderkey"))
    return t(spark, sf_dir, "orders").withColumn("k", k).where("k <= 3").select("o_custkey", "o_orderkey")


_SETS = {"union": "UNION", "intersect_all": "INTERSECT ALL", "except_all": "EXCEPT ALL"}
for _kind, _op in _SETS.items():

    @query(f"op_set_{_kind}", f"WITH {sql.PAIRS['all']} SELECT page, url FROM asked {_op} SELECT page, url FROM stored")
    def op_set(spark, sf_dir, kind=_kind):
        """Multiset comparison of requested and crawled URLs."""
        a, b = (x.select("page", "url") for x in corpus.page_url_pairs(spark, sf_dir))
        return {"union": lambda: a.union(b).distinct(), "intersect_all": lambda: a.intersectAll(b), "except_all": lambda: a.exceptAll(b)}[kind]()


@query("op_fn_string", "SELECT page_id, upper(substr(url, 1, 10)) AS a, length(url) AS b, levenshtein(url, 'http://example.com/') AS c, sha256(url) AS d, translate(url, 'abc', 'xyz') AS e, split_part(url, '/', 3) AS f FROM pages")
def op_fn_string(spark, sf_dir):
    u = F.col("url")
    return t(spark, sf_dir, "pages").select("page_id", F.upper(F.substring(u, 1, 10)).alias("a"), F.length(u).cast("long").alias("b"), F.levenshtein(u, F.lit("http://example.com/")).cast("long").alias("c"), F.sha2(u, 256).alias("d"), F.translate(u, "abc", "xyz").alias("e"), F.split_part(u, F.lit("/"), F.lit(3)).alias("f"))


@query("op_fn_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS VARCHAR)[1:10] AS m, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS d, epoch_us(o_orderdate) AS us, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS w FROM orders")
def op_fn_date(spark, sf_dir):
    o = F.col("o_orderdate")
    return t(spark, sf_dir, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("m"), F.datediff(o, F.lit("1995-01-01")).cast("long").alias("d"), F.unix_micros(o.cast("timestamp")).alias("us"), F.dayofweek(o).alias("w"))


@query("op_fn_math", "SELECT p_partkey, p_size % 7 AS m, CAST(floor(p_retailprice / 3) AS BIGINT) AS f, CAST(ceil(p_retailprice / 3) AS BIGINT) AS c, round(ln(p_size), 6) AS l, p_partkey // 10 AS d FROM part")
def op_fn_math(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.pmod("p_size", F.lit(7)).alias("m"), F.floor(F.col("p_retailprice") / 3).alias("f"), F.ceil(F.col("p_retailprice") / 3).alias("c"), F.round(F.ln("p_size"), 6).alias("l"), F.expr("p_partkey div 10").alias("d"))


@query("op_fn_array", "SELECT vec_id, len(embedding) AS n, round(list_max(embedding)::DOUBLE, 6) AS hi, len(list_filter(embedding, lambda x: x > 0)) AS pos, list_bool_or(list_transform(embedding, lambda x: x > 0.3)) AS big FROM embeddings")
def op_fn_array(spark, sf_dir):
    v = F.col("embedding")
    return t(spark, sf_dir, "embeddings").select("vec_id", F.size(v).cast("long").alias("n"), F.round(F.array_max(v).cast("double"), 6).alias("hi"), F.size(F.filter(v, lambda x: x > 0)).cast("long").alias("pos"), F.exists(v, lambda x: x > 0.3).alias("big"))


@query("op_fn_map", "SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def op_fn_map(spark, sf_dir):
    c = t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0).cast("long")).alias("views"), F.size(F.map_filter("m", lambda k, v: v > 0)).cast("long").alias("kinds"))


@query("op_fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, '{\"k\":' || CAST(json_extract(props, '$.k') AS VARCHAR) || '}' AS again FROM events")
def op_fn_json(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int").alias("p")).select("event_id", "p.k", F.to_json("p").alias("again"))


@query("op_fn_variant", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def op_fn_variant(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


@query("op_udf_arrow", "SELECT page_id, octet_length(encode(html)) AS raw FROM pages")
def op_udf_arrow(spark, sf_dir):
    """Compressed sizes by an Arrow-batched function; only that they are smaller can be said in SQL."""
    import zlib

    @F.pandas_udf("long")
    def packed(s: pd.Series) -> pd.Series:
        return s.map(lambda x: len(zlib.compress(x.encode())))

    return t(spark, sf_dir, "pages").select("page_id", F.octet_length("html").cast("long").alias("raw"), packed("html").alias("z")).where("z <= raw").select("page_id", "raw")


@query("op_udaf_ranges", f"WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')} SELECT url, hash, CAST(sum(stop - start) AS BIGINT) AS bytes FROM u GROUP BY url, hash")
def op_udaf_ranges(spark, sf_dir):
    """Union length of ranges by a grouped-aggregate function on collapsed ranges."""

    @F.pandas_udf("long")
    def union_length(start: pd.Series, end: pd.Series) -> int:
        reach = total = 0
        for s, e in sorted(zip(start, end, strict=True)):
            total += max(0, e - max(s, reach))
            reach = max(reach, e)
        return total

    return ranges.clean(executed(spark, sf_dir), ["url", "hash"]).groupBy("url", "hash").agg(union_length("start", "end").alias("bytes"))


@query("op_udtf_script")
def op_udtf_script(spark, sf_dir):
    """A table function that lists a script's functions and calls, joined laterally."""
    sqlfront.register(spark, sf_dir)
    scripts(spark, sf_dir).createOrReplaceTempView("page_scripts")
    return spark.sql("SELECT page_id, nth, name, kind FROM page_scripts, LATERAL js_functions(src)")


@query(
    "op_sql_front",
    f"""WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.records()}, r AS (SELECT url, count(*) AS records, sum(stop - start) AS bytes FROM records GROUP BY url)
SELECT regexp_extract(url, '^https://([^/]*)', 1) AS host, CAST(sum(records) AS BIGINT) AS records, CAST(sum(bytes) AS BIGINT) AS bytes FROM r GROUP BY 1""",
)
def op_sql_front(spark, sf_dir):
    """Methods called from SQL: the partition store as a view and a URL function."""
    sqlfront.register(spark, sf_dir)
    return spark.sql("SELECT url_host(url) AS host, count(*) AS records, sum(end - start) AS bytes FROM partition_record GROUP BY 1")


@query("op_sql_classes", f"WITH {sql.ACCESS['server_only']} SELECT CASE action WHEN 'click' THEN 'navigational' WHEN 'view' THEN 'informational' ELSE 'transactional' END AS kind, count(DISTINCT (page, handler)) AS handlers FROM access GROUP BY 1")
def op_sql_classes(spark, sf_dir):
    """Handlers by class, from SQL."""
    sqlfront.register(spark, sf_dir)
    return spark.sql("SELECT interaction_class(action) AS kind, count(DISTINCT page, handler) AS handlers FROM state_access GROUP BY 1")


def _day(c):
    return F.date_format(c, "yyyy-MM-dd HH:mm")


@query("op_stream_tumbling", "SELECT strftime(d, '%Y-%m-%d %H:%M') AS start, pages FROM (SELECT date_trunc('day', ts) AS d, count(*) AS pages FROM events GROUP BY 1)")
def op_stream_tumbling(spark, sf_dir):
    """Complete mode over a finite stream gives every window."""
    return streams.drained(streams.throughput(streams.event_stream(spark, sf_dir)), "complete").select(_day("start").alias("start"), "pages")


@query("w34s_throughput_stream", "SELECT strftime(d, '%Y-%m-%d %H:%M') AS start, pages, round(pages / 86400, 9) AS per_second FROM (SELECT date_trunc('day', ts) AS d, count(*) AS pages FROM events GROUP BY 1)")
def w34s(spark, sf_dir):
    """Crawl throughput as a stream."""
    done = streams.drained(streams.throughput(streams.event_stream(spark, sf_dir)), "complete")
    return done.select(_day("start").alias("start"), "pages", F.round(F.col("pages") / 86400, 9).alias("per_second"))


@query("op_stream_sliding", "SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, count(*) AS pages FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts) - to_hours(h) FOR h IN [0, 6, 12, 18]]) AS s FROM events) GROUP BY s")
def op_stream_sliding(spark, sf_dir):
    return streams.drained(streams.throughput(streams.event_stream(spark, sf_dir), "1 day", "6 hours"), "complete").select(_day("start").alias("start"), "pages")


#: What a stream's watermark reaches when all rows have come, in whole milliseconds as Spark keeps it.
_MARK = "(SELECT make_timestamp(epoch_us(max(ts)) // 1000 * 1000 - 3600000000) FROM events)"


@query(
    "op_stream_session",
    f"""WITH e AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTES OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS nth FROM e)
SELECT user_id, min(ts) AS start, count(*) AS events FROM n GROUP BY user_id, nth HAVING max(ts) + INTERVAL 30 MINUTES <= {_MARK}""",
)
def op_stream_session(spark, sf_dir):
    return streams.drained(streams.sessions(streams.event_stream(spark, sf_dir)), "append")


@query("op_stream_dedup", "SELECT count(DISTINCT (user_id, event_type)) AS kept FROM events")
def op_stream_dedup(spark, sf_dir):
    """First delivery of each (user, type), with a watermark longer than the stream."""
    s = streams.event_stream(spark, sf_dir, "400 days")
    return streams.drained(streams.recrawl_dedup(s, ["user_id", "event_type"])).agg(F.count("*").alias("kept"))


@query("op_stream_late", f"SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS pages FROM events GROUP BY 1 HAVING date_trunc('day', ts)::TIMESTAMP + INTERVAL 1 DAY <= {_MARK}")
def op_stream_late(spark, sf_dir):
    """Append mode emits only windows the watermark has closed; later rows for them are dropped."""
    return streams.drained(streams.throughput(streams.event_stream(spark, sf_dir)), "append")


@query("op_stream_state", f"WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {sql.islands('exec_range', 'u')} SELECT url, hash, CAST(sum(stop - start) AS BIGINT) AS bytes FROM u GROUP BY url, hash")
def op_stream_state(spark, sf_dir):
    """The streaming partition store over ranges that arrive as files: what it stores is the union."""
    feed = written(executed(spark, sf_dir).where("start < end").select("url", "hash", "start", "end", "snap", "crawl_ts").withColumn("crawl_ts", F.col("crawl_ts").cast("timestamp")), "range-feed")
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        source = spark.readStream.schema(feed.schema).parquet(feed.inputFiles()[0].rpartition("/")[0])
        records = streams.drained(streams.partition_store(source))
    finally:
        spark.conf.set(provider, before)
    return records.groupBy("url", "hash").agg(F.sum(F.col("end") - F.col("start")).alias("bytes"))


@query(
    "w29s_serving_index_stream",
    f"""WITH {PACKED_SQL['lean']} SELECT url, crawl_ts, container, "offset" FROM (SELECT url, crawl_ts, max(hash) AS hash FROM kept WHERE ext = 'js' GROUP BY ALL) JOIN (SELECT url, hash, container, "offset" FROM packed) USING (url, hash)""",
)
def w29s(spark, sf_dir):
    """The serving index derived asynchronously: record files arrive as a stream, each batch adds its entries once."""
    feed = written(packed(spark, sf_dir, "lean").select("url", "hash", "container", "offset"), "record-feed")
    stream = spark.readStream.schema(feed.schema).option("maxFilesPerTrigger", 2).parquet(feed.inputFiles()[0].rpartition("/")[0])
    return streams.serving_entries(stream, kept_scripts(spark, sf_dir))
