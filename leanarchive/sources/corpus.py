"""Archive tables derived from the given ones by deterministic column expressions, and corpus sampling."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crawl_fetch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per fetched resource of a snapshot: site = nation, page = customer, snapshot = order, fetch = line item.

    q, d, t, rf and z are small integers and a flag that fixtures of needed
    ranges and client variants use. The customer and part sides carry only
    their keys and names; Spark picks the join by their size.
    """
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_type")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    inside = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice")
    rows = li.withColumn("seq", F.row_number().over(inside)).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey")).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    third = F.col("l_suppkey") % 10 >= 3
    ext = F.when(F.col("p_type").isin("PROMO", "STANDARD", "SMALL"), "js").when(F.col("p_type") == "LARGE", "jpg").when(F.col("p_type") == "ECONOMY", "css").otherwise("woff")
    rows = rows.select(
        F.col("c_nationkey").alias("site"), F.col("o_custkey").alias("page"), F.col("o_orderkey").alias("snap"), F.col("o_orderdate").alias("crawl_ts"), "seq", third.alias("third_party"),
        F.when(third, F.concat(F.lit("provider"), F.col("l_suppkey") % 20, F.lit(".example.net"))).otherwise(F.concat(F.lit("site"), "c_nationkey", F.lit(".example.com"))).alias("host"),
        F.when(F.col("p_type") == "PROMO", "promo-sdk/").otherwise("").alias("dir"), F.regexp_replace("p_name", " ", "-").alias("fname"), ext.alias("ext"), F.expr("year(l_shipdate) div 4").cast("int").alias("ver"),
        F.col("l_quantity").cast("int").alias("q"), F.round(F.col("l_discount") * 100).cast("int").alias("d"), F.round(F.col("l_tax") * 100).cast("int").alias("t"), F.col("l_returnflag").alias("rf"), (F.col("l_partkey") % 7).cast("int").alias("z"), F.col("o_orderpriority").alias("priority"),
    )
    file = F.concat("host", F.lit("/"), "dir", "fname", F.lit("."), "ext")
    size = 1000 + (F.length("fname") * 7919 + F.length("host") * 3571 + F.length("dir") * 911 + F.col("ver") * 37) % 40000
    return rows.select(
        "site", "page", "snap", "crawl_ts", "seq", F.when(F.col("seq") > 1, F.expr("seq div 2").cast("int")).alias("initiator_seq"), "third_party", "host",
        F.concat(F.lit("https://"), file).alias("url"), "ext", F.sha2(F.concat(file, F.lit("#"), "ver"), 256).alias("hash"), size.cast("long").alias("len"), "q", "d", "t", "rf", "z", "priority",
    )


def exec_ranges(scripts: DataFrame) -> DataFrame:
    """Byte ranges that ran in each script fetch: what the load ran, and what its handlers ran."""
    size, d, q, t = F.col("len"), F.expr("d div 6 * 5"), F.expr("(q + 24) div 25 * 25"), F.expr("t div 5 * 10")

    def percent(x):
        return F.floor(size * x / 100).cast("long")

    phases = F.array(
        F.struct(F.lit("load").alias("phase"), percent(d).alias("start"), percent(d + q).alias("end"), F.lit(True).alias("on")),
        F.struct(F.lit("handler").alias("phase"), percent(60 + t).alias("start"), percent(75 + t).alias("end"), (F.col("rf") != "N").alias("on")),
    )
    return scripts.withColumn("p", F.explode(phases)).where("p.on").select("site", "page", "snap", "crawl_ts", "url", "hash", "len", "third_party", "p.phase", "p.start", "p.end", (F.col("rf") == "R").alias("registered"), "seq")


def handler_script(access: DataFrame) -> DataFrame:
    """(page, src): a script text a page whose functions are its handlers and use the state that access says: local keys are variables around them, shared ones globals.

    A page's handlers and state keys are bounded by its markup, not by its visits.
    """
    name = F.regexp_replace("key", "[^A-Za-z0-9]", "_")
    used = access.select("page", F.regexp_replace("handler", "[^A-Za-z0-9]", "_").alias("f"), name.alias("name"), F.col("key").startswith("local:").alias("local")).distinct()
    bodies = used.groupBy("page", "f").agg(F.array_sort(F.collect_set("name")).alias("names"), F.collect_set(F.when(F.col("local"), F.col("name"))).alias("locals"))
    text = F.concat(F.lit("function "), "f", F.lit("() { use("), F.concat_ws(", ", "names"), F.lit("); }"))
    per = bodies.groupBy("page").agg(F.array_sort(F.collect_list(text)).alias("fs"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("locals")))).alias("vs"))
    declared = F.when(F.size("vs") > 0, F.concat(F.lit("var "), F.concat_ws(", ", "vs"), F.lit("; "))).otherwise("")
    return per.select("page", F.concat(F.lit("(function () { "), declared, F.concat_ws(" ", "fs"), F.lit(" })();")).alias("src"))


def state_access(spark: SparkSession, sf_dir: str, variant: str = "server_only") -> DataFrame:
    """Handler state accesses from events; variant "all" makes every key shared, which violates the disjointness on purpose."""
    e = table(spark, sf_dir, "events").where("event_type <> 'error'").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    kind = F.col("event_type")
    handler = F.concat(kind, F.lit("/"), F.col("k") % 4)
    shared = F.concat(F.lit("shared:"), "k")
    local = F.concat(F.lit("local:"), handler, F.lit(":"), F.col("k"))
    return e.select(
        F.col("user_id").alias("page"), handler.alias("handler"), F.when(kind == "signup", "FORM").when(kind == "purchase", "INPUT").when(kind == "click", "A").otherwise("DIV").alias("tag"),
        kind.isin("signup", "purchase").alias("has_action"), (F.when(kind.isin("click", "view"), local).otherwise(shared) if variant == "server_only" else shared).alias("key"),
        F.when(F.col("event_id") % 2 == 0, "write").otherwise("read").alias("mode"), (F.floor("value") % 3 == 0).alias("in_branch"),
        F.when(F.col("event_id") % 11 == 0, "date").when(F.col("event_id") % 11 == 1, "random").alias("api"), kind.alias("action"),
    )


def client_loads(fetches: DataFrame) -> DataFrame:
    """(client, page = snap, pos, url, side, len): what each client asks for in replay (side a), and what a desktop crawl stored (side b).

    client: unpinned (a phone) or pinned. Which scripts depend on screen width,
    device, time or presence follows z. One pass over the fetches.
    """
    z, url, snap = F.col("z"), F.col("url"), F.col("snap").cast("string")
    width, later = F.concat(url, F.lit("?w=1920")), F.concat(url, F.lit("?t="), (F.col("snap") + 1).cast("string"))
    stored = F.when(z == 0, width).when(z == 3, F.concat(url, F.lit("?t="), snap)).otherwise(url)
    mobile = F.regexp_replace(url, r"\.([a-z]+)$", "-m.$1")
    phone = F.when(z == 0, F.array(F.concat(url, F.lit("?w=375")))).when(z == 1, F.array(mobile)).when(z == 2, F.array().cast("array<string>")).when(z == 3, F.array(later)).when(z == 4, F.array(url, F.concat(url, F.lit("?extra")))).otherwise(F.array(url))
    asked = {"unpinned": phone, "pinned": F.array(F.when(z == 0, width).when(z == 3, later).otherwise(url))}

    def rows(client: str, side: str, urls):
        return F.transform(urls, lambda u, i: F.struct(F.lit(client).alias("client"), F.lit(side).alias("side"), (2 * F.col("seq") + i).cast("int").alias("pos"), u.alias("url")))

    every = F.concat(*[rows(c, "a", asked[c]) for c in asked], *[rows(c, "b", F.array(stored)) for c in asked])
    return fetches.select("site", F.col("snap").alias("page"), "len", F.explode(every).alias("r")).select("r.client", "site", "page", "r.pos", "r.url", "r.side", "len")


def client_requests(fetches: DataFrame, pinned: bool) -> tuple[DataFrame, DataFrame]:
    """(requests, crawled) of one client, see client_loads."""
    loads = client_loads(fetches).where(F.col("client") == ("pinned" if pinned else "unpinned"))
    return tuple(loads.where(F.col("side") == s).select("site", "page", "pos", "url", "len") for s in "ab")


def page_url_pairs(spark: SparkSession, sf_dir: str, sources: str = "all") -> tuple[DataFrame, DataFrame]:
    """(requests, crawled) of real-looking URLs, grouped by host as page. sources: "all" or "drp" (only query strings vary)."""
    p = table(spark, sf_dir, "pages").select("page_id", "url", F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("page"))
    bust = F.concat(F.regexp_replace("url", r"[?#].*$", ""), F.lit("?cb="), (F.col("page_id") * 7919 % 100000).cast("string"))
    digits = F.regexp_replace("url", "([0-9]+)", F.concat(F.lit("$1"), (F.col("page_id") % 10).cast("string")))
    mobile, k = F.concat("url", F.lit("-m")), F.col("page_id") % 5
    if sources == "all":
        url = F.when(k == 0, F.col("url")).when(k == 1, bust).when(k == 2, digits).when(k == 3, mobile)
    else:
        url = F.when(k == 1, bust).otherwise(F.col("url"))
    return p.select("page", F.col("page_id").alias("pos"), url.alias("url")).where("url is not null"), p.select("page", F.col("page_id").alias("pos"), "url")


def screenshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pixel vectors of crawl and replay; a few replays differ in one pixel, by animation or clock."""
    e = table(spark, sf_dir, "embeddings")
    changed = F.transform("embedding", lambda x, i: F.when((F.col("vec_id") % 27 == 0) & (i == 0), x + F.lit(1.0).cast("float")).otherwise(x))
    return e.select("vec_id", "label", F.col("embedding").alias("crawl"), changed.alias("replay"), F.when(F.col("vec_id") % 27 != 0, None).when(F.col("vec_id") % 54 == 0, "animation").otherwise("clock").alias("cause"))


def error_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors per page and day in live (even ids) and archived (odd ids) loads."""
    e = table(spark, sf_dir, "events")
    bad = F.col("event_type") == "error"
    return e.groupBy(F.col("user_id").alias("page"), F.to_date("ts").alias("day")).agg(
        F.count_if(bad & (F.col("event_id") % 2 == 0)).alias("live_errors"), F.count_if(bad & (F.col("event_id") % 2 == 1)).alias("archived_errors"), F.count_if(bad).alias("errors")
    )


def stratified(sites: DataFrame, strata: str, per_stratum: int, key: str, seed: int = 1) -> DataFrame:
    """per_stratum rows of each stratum in the order of a hash of their key: stable under growth of other strata."""
    order = W.partitionBy(strata).orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col(key).cast("string")).cast("binary")), key)
    return sites.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= per_stratum).drop("nth")


def sample_corpus(sites: DataFrame, pages: DataFrame, snaps: DataFrame, per_stratum: int, internal_pages: int, snaps_per_site: int) -> DataFrame:
    """Snapshots of sampled sites: a landing page (smallest id) and internal pages each, latest snapshots first.

    sites: site, stratum; pages: page, site; snaps: snap, page, crawl_ts.
    """
    chosen = stratified(sites, "stratum", per_stratum, "site")
    nth = F.row_number().over(W.partitionBy("site").orderBy("page"))
    own = pages.join(chosen, "site", "left_semi").withColumn("nth", nth).where(F.col("nth") <= internal_pages + 1).withColumn("landing", F.col("nth") == 1).drop("nth")
    late = F.row_number().over(W.partitionBy("site").orderBy(F.desc("crawl_ts"), F.desc("snap")))
    return snaps.join(own, "page").withColumn("nth", late).where(F.col("nth") <= snaps_per_site).drop("nth").join(chosen, "site")
