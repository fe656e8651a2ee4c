"""Interaction experiments: handlers, their state dependence, and what configurations preserve."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.functions import pagehtml
from leanarchive.operators import filterlist, metrics
from leanarchive.operators import handlers as h
from leanarchive.plans import sql
from leanarchive.plans.pipeline import run
from leanarchive.plans.registry import query
from leanarchive.plans.storage import fetches
from leanarchive.sources import corpus
from leanarchive.sources.shared import written

A = sql.ACCESS["server_only"]


def access(spark, sf_dir, variant="server_only"):
    return corpus.state_access(spark, sf_dir, variant)


_WORDS = "|".join(h.KEYWORDS)


@query(
    "w07_keyword_handlers",
    f"""WITH {A}, frames AS (SELECT page_id AS page, '' AS around, lower(html) AS html FROM pages UNION ALL SELECT page_id, 'nav', unnest(regexp_extract_all(lower(html), '(?s)<nav[^>]*>(.*?)</nav>', 1)) FROM pages),
e AS (SELECT page, around, unnest(regexp_extract_all(html, '<[a-z][a-z0-9]*(?: [^>]*)?>')) AS el FROM frames),
nodes AS (SELECT page, upper(regexp_extract(el, '^<([a-z0-9]+)', 1)) AS tag, around = 'nav' OR regexp_matches(regexp_replace(el, '^<[a-z0-9]+', ''), '{_WORDS}') AS hinted FROM e),
hit AS (SELECT DISTINCT page, tag FROM nodes WHERE hinted), f AS (SELECT DISTINCT page, handler, tag FROM access)
SELECT count(DISTINCT f.page) AS pages, count(DISTINCT hit.page) AS hinted, count(hit.page) AS handlers, round(count(DISTINCT hit.page) / count(DISTINCT f.page), 6) AS share FROM f LEFT JOIN hit ON f.page = hit.page AND f.tag = hit.tag""",
)
def w07(spark, sf_dir):
    """Pages with a handler on an element whose attributes hold one of the 13 words, or that stands in navigation, and those handlers.

    Handlers stand on their page's elements of their tag.
    """
    html = F.lower("html")
    frames = F.concat(F.array(F.struct(F.lit("").alias("around"), html.alias("html"))), F.transform(F.regexp_extract_all(html, F.lit("(?s)<nav[^>]*>(.*?)</nav>"), 1), lambda x: F.struct(F.lit("nav").alias("around"), x.alias("html"))))
    inside = corpus.table(spark, sf_dir, "pages").select(F.col("page_id").alias("page"), F.explode(frames).alias("f")).select("page", "f.*")
    elements = inside.select("page", "around", F.explode(F.regexp_extract_all("html", F.lit("<[a-z][a-z0-9]*(?: [^>]*)?>"), 0)).alias("el"))
    nodes = elements.select("page", F.upper(F.regexp_extract("el", "^<([a-z0-9]+)", 1)).alias("tag"), F.create_map(F.lit("own"), F.regexp_replace("el", "^<[a-z0-9]+", ""), F.lit("around"), F.col("around")).alias("attributes"))
    hit = h.by_keyword(nodes).where("hinted").select("page", "tag", F.col("page").alias("hit")).distinct()
    on = access(spark, sf_dir).select("page", "handler", "tag").distinct().join(hit, ["page", "tag"], "left")
    return on.agg(F.count_distinct("page").alias("pages"), F.count_distinct("hit").alias("hinted"), F.count("hit").alias("handlers")).withColumn("share", metrics.ratio(F.col("hinted"), F.col("pages")))


@query("w19_handler_counts", f"WITH {A}, per AS (SELECT page, count(DISTINCT handler) AS live, count(DISTINCT handler) FILTER (NOT has_action) AS archived FROM access GROUP BY page) SELECT round(quantile_cont(live, 0.5), 6) AS live_p50, round(quantile_cont(live, 0.9), 6) AS live_p90, round(quantile_cont(archived, 0.5), 6) AS archived_p50, round(quantile_cont(archived, 0.9), 6) AS archived_p90 FROM per")
def w19(spark, sf_dir):
    per = h.counts(access(spark, sf_dir))
    return per.agg(*[F.round(F.percentile(c, p), 6).alias(f"{c}_p{round(p * 100)}") for c in ("live", "archived") for p in (0.5, 0.9)])


@query("w19b_firing_plan", f"WITH {A} SELECT DISTINCT page, handler, action, CASE WHEN action IN ('click', 'view') THEN '0,0' ELSE '' END AS input FROM access")
def w19b(spark, sf_dir):
    return h.firing_plan(access(spark, sf_dir))


_PAIRS = """each AS (SELECT page, handler, key, mode, bool_or(in_branch) AS in_branch FROM access GROUP BY ALL),
pairs AS (SELECT w.page, w.handler AS writer, r.handler AS reader, bool_or(r.in_branch) AS branch FROM each w JOIN each r ON w.page = r.page AND w.key = r.key WHERE w.mode = 'write' AND r.mode = 'read' GROUP BY ALL)"""


@query("w20_rw_dependency", f"WITH {A}, {_PAIRS} SELECT page, writer, reader, branch FROM pairs")
def w20(spark, sf_dir):
    return h.rw_pairs(access(spark, sf_dir))


def _incidence_sql(variant: str, works: str) -> str:
    return f"SELECT '{variant}' AS variant, '{works}' AS handlers, count(DISTINCT page) AS with_pair, count(*) AS pairs, count(DISTINCT page) FILTER (branch AND writer <> reader) AS with_branch_pair FROM (WITH {sql.ACCESS[variant].replace('WHERE event_type <>', ('WHERE event_type IN ($$click$$, $$view$$) AND event_type <>' if works == 'archived' else 'WHERE event_type <>'))}, {_PAIRS} SELECT * FROM pairs)"


@query("w20b_dependency_incidence", " UNION ALL ".join(_incidence_sql(v, w) for v in ("server_only", "all") for w in ("live", "archived")))
def w20b(spark, sf_dir):
    parts = []
    for v in ("server_only", "all"):
        a = h.archive_functional(access(spark, sf_dir, v))
        for name, rows in (("live", a), ("archived", a.where("works"))):
            pair = F.col("branch") & (F.col("writer") != F.col("reader"))
            parts.append(h.rw_pairs(rows).agg(F.lit(v).alias("variant"), F.lit(name).alias("handlers"), F.count_distinct("page").alias("with_pair"), F.count("*").alias("pairs"), F.count_distinct(F.when(pair, F.col("page"))).alias("with_branch_pair")))
    return reduce(DataFrame.unionByName, parts)


@query("w21_input_sensitive", f"WITH {A}, e AS (SELECT page, handler, bool_and(NOT has_action) AS works FROM access WHERE action IN ('click', 'signup', 'purchase') GROUP BY ALL HAVING bool_or(in_branch)) SELECT works, count(*) AS handlers, count(DISTINCT page) AS pages FROM e GROUP BY works")
def w21(spark, sf_dir):
    return h.input_sensitive(access(spark, sf_dir)).groupBy("works").agg(F.count("*").alias("handlers"), F.count_distinct("page").alias("pages"))


@query("w22_api_use", f"WITH {A} SELECT page, count(DISTINCT handler) FILTER (api = 'date') AS date, count(DISTINCT handler) FILTER (api = 'random') AS random FROM access WHERE NOT has_action AND api IS NOT NULL GROUP BY page")
def w22(spark, sf_dir):
    return h.api_use(access(spark, sf_dir))


_EDGES = f"{A}, {_PAIRS}, edges AS (SELECT page, writer AS src, reader AS dst FROM pairs WHERE writer <> reader)"


@query(
    "w13_taint_branches",
    f"""WITH RECURSIVE {_EDGES}, reached AS (SELECT DISTINCT page, handler AS node FROM access WHERE api IS NOT NULL UNION SELECT e.page, e.dst FROM reached r JOIN edges e ON r.page = e.page AND r.node = e.src)
SELECT DISTINCT a.page, a.handler FROM access a SEMI JOIN reached r ON a.page = r.page AND a.handler = r.node WHERE in_branch""",
)
def w13(spark, sf_dir):
    """Handlers with a branch that date or random values may reach."""
    return h.reaches_branch(access(spark, sf_dir), F.col("api").isNotNull())


@query(
    "w52_server_reachability",
    f"""WITH RECURSIVE {_EDGES}, reached AS (SELECT DISTINCT page, handler AS node FROM access WHERE has_action UNION SELECT e.page, e.dst FROM reached r JOIN edges e ON r.page = e.page AND r.node = e.src) SELECT page, count(*) AS reached FROM reached GROUP BY page""",
)
def w52(spark, sf_dir):
    """Code reachable from handlers that call the server."""
    a = access(spark, sf_dir)
    roots = a.where("has_action").select("page", F.col("handler").alias("node"))
    return h.reachable(h.dependence_edges(a), roots).groupBy("page").agg(F.count("*").alias("reached"))


@query("w08_closure_pages", f"WITH {A} SELECT count(DISTINCT page) AS pages, count(DISTINCT page) FILTER (key LIKE 'local:%') AS closure_pages FROM access")
def w08(spark, sf_dir):
    """Pages with a handler that uses state of an enclosing function, found by parsing each page's script."""
    scripts = corpus.handler_script(access(spark, sf_dir))
    readers = pagehtml.closure_readers(scripts).select("page", F.col("page").alias("closure")).distinct()
    return scripts.select("page").join(readers, "page", "left").agg(F.count("*").alias("pages"), F.count("closure").alias("closure_pages"))


@query("w08c_aliases", f"WITH {A}, k AS (SELECT DISTINCT page, regexp_replace(key, '[^A-Za-z0-9]', '_', 'g') AS name FROM access WHERE key LIKE 'shared:%') SELECT page, count(*) AS aliases, count(*) AS globals FROM k GROUP BY page")
def w08c(spark, sf_dir):
    """Names that chains of assignments make stand for a global: each shared key gets an alias of an alias in its page's script."""
    shared = access(spark, sf_dir).where("key like 'shared:%'").select("page", F.regexp_replace("key", "[^A-Za-z0-9]", "_").alias("name")).distinct()
    lines = shared.groupBy("page").agg(F.concat_ws(" ", F.collect_list(F.concat(F.lit("var a_"), "name", F.lit(" = "), "name", F.lit("; var b_"), "name", F.lit(" = a_"), "name", F.lit(";")))).alias("src"))
    roots = h.resolve_aliases(pagehtml.alias_assignments(lines)).where("alias like 'b~_%' escape '~'")
    return roots.groupBy("page").agg(F.count("*").alias("aliases"), F.count_distinct("root").alias("globals"))


@query(
    "w51_heap_alternates",
    f"""WITH {A}, e AS (SELECT page, handler, bool_and(key LIKE 'shared:%') AS g FROM access GROUP BY ALL)
SELECT 'screenshot' AS format, count(*) AS handlers, CAST(0 AS BIGINT) AS preserved, 1.0::DOUBLE AS crawl_cost FROM e UNION ALL SELECT 'heap_global', count(*), count(*) FILTER (g), 1.0 FROM e UNION ALL SELECT 'heap_all', count(*), count(*), 2.0 FROM e""",
)
def w51(spark, sf_dir):
    """Handlers that alternate formats keep: none, those on global state alone, or all at twice the crawl cost."""
    a = access(spark, sf_dir)
    parts = [h.heap(a, s).agg(F.lit(n).alias("format"), F.sum("handlers").alias("handlers"), F.sum("preserved" if n != "screenshot" else F.lit(0).cast("long")).alias("preserved"), F.lit(c).alias("crawl_cost")) for n, s, c in (("screenshot", (), 1.0), ("heap_global", ("shared",), 1.0), ("heap_all", None, 2.0))]
    return reduce(DataFrame.unionByName, parts)


#: Where each configuration keeps code, in DuckDB's words: (url, hash, start, stop).
_STORED = {
    "incumbent": "SELECT url, hash, 0 AS start, min(len) AS stop FROM fetched WHERE ext = 'js' GROUP BY url, hash",
    "filter_only": "SELECT url, hash, 0 AS start, min(len) AS stop FROM kept WHERE ext = 'js' GROUP BY url, hash",
    "lean": "SELECT url, hash, start, stop FROM exec_range",
    "no_third_party": "SELECT url, hash, 0 AS start, min(len) AS stop FROM fetched WHERE ext = 'js' AND NOT third_party GROUP BY url, hash",
    "registered_only": "SELECT url, hash, start, stop FROM exec_range WHERE phase = 'handler' AND registered",
}
_NEEDS = """i AS (SELECT snap, seq, CASE z % 3 WHEN 0 THEN 'navigational' ELSE 'informational' END AS kind FROM kept WHERE ext = 'js' AND rf = 'R' AND z % 3 <> 2),
needs AS (
  SELECT i.snap, i.seq, i.kind, e.url, e.hash, e.start, e.stop FROM i JOIN exec_range e ON i.snap = e.snap AND i.seq = e.seq WHERE e.start < e.stop
  UNION ALL SELECT i.snap, i.seq, i.kind, e.url, e.hash, e.start, e.stop FROM i JOIN kept c ON c.snap = i.snap AND c.initiator_seq = i.seq AND c.seq <> i.seq AND c.ext = 'js' AND c.rf = 'A'
  JOIN exec_range e ON e.snap = c.snap AND e.seq = c.seq AND e.phase = 'handler' WHERE e.start < e.stop)"""


def _preserved_sql(config: str) -> str:
    return f"""SELECT '{config}' AS config, kind, count(*) AS interactions, count(*) FILTER (ok) AS preserved FROM (WITH {sql.FETCH}, {sql.KEPT}, {sql.EXEC}, {_NEEDS}, held AS ({_STORED[config]}), {sql.islands('held', 'u')},
met AS (SELECT n.snap, n.seq, n.kind, n.url, n.hash, n.start, n.stop, bool_or(coalesce(u.start <= n.start AND u.stop >= n.stop, false)) AS ok FROM needs n LEFT JOIN u ON n.url = u.url AND n.hash = u.hash GROUP BY ALL)
SELECT snap, seq, kind, bool_and(ok) AS ok FROM met GROUP BY ALL) GROUP BY kind"""


@query("w33_interactions_by_config", " UNION ALL ".join(_preserved_sql(c) for c in _STORED))
def w33(spark, sf_dir):
    """Navigational and informational handlers of unfiltered scripts, and how many of them each configuration's archive can run.

    A handler needs what its script ran at load, its own code, and the code of
    functions it calls in scripts that its script brought in; it works if the
    stored ranges of those file versions cover all of it.
    """
    f = fetches(spark, sf_dir)
    kept = filterlist.apply(f, filterlist.variant("curated+public"), mode="drop").where("ext = 'js'")
    ran = written(corpus.exec_ranges(kept).where("start < end").join(kept.select("snap", "seq", "initiator_seq", "z", "rf"), ["snap", "seq"]), "ran")
    kind = F.when(F.col("z") % 3 == 0, "navigational").otherwise("informational")
    fired = ran.where("rf = 'R' and z % 3 <> 2 and phase = 'handler'").select("snap", "seq", kind.alias("kind"))
    own = fired.join(ran.select("snap", "seq", "url", "hash", "start", "end"), ["snap", "seq"])
    called = ran.where("rf = 'A' and phase = 'handler' and initiator_seq <> seq").select("snap", F.col("initiator_seq").alias("seq"), "url", "hash", "start", "end")
    needs = written(own.unionByName(fired.join(called, ["snap", "seq"])).distinct(), "needs")
    return reduce(DataFrame.unionByName, [h.preserved(needs, run(f, c).records.where(F.col("url").endswith(".js"))).groupBy("kind").agg(F.count("*").alias("interactions"), F.count_if("works").alias("preserved")).select(F.lit(c).alias("config"), "kind", "interactions", "preserved") for c in _STORED])
