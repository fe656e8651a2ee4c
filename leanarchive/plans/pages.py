"""Page experiments on real markup and text: inline scripts, rewriting, fragments, sub-file deduplication, shared libraries."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.functions import automaton, jsparse, pagehtml
from leanarchive.operators import filterlist, metrics, retrofit, store
from leanarchive.plans import sql
from leanarchive.plans.registry import query
from leanarchive.sources import corpus

#: Passages of one automaton.
MOST_PASSAGES = 20_000
SCRIPT = r"(?s)<script[^>]*>(.*?)</script>"


def pages(spark, sf_dir):
    return corpus.table(spark, sf_dir, "pages")


_SHARE = r"s AS (SELECT page_id, CAST(coalesce(list_sum(list_transform(regexp_extract_all(html, '(?s)<script[^>]*>(.*?)</script>', 1), lambda x: length(x))), 0) AS BIGINT) AS js, length(html) AS n FROM pages)"


@query("w01_js_share_cdf", f"WITH {_SHARE}, v AS (SELECT round(js / n, 6) AS share FROM s), c AS (SELECT share, count(*) AS pages FROM v GROUP BY share) SELECT share, round(sum(pages) OVER (ORDER BY share) / sum(pages) OVER (), 6) AS cdf FROM c")
def w01(spark, sf_dir):
    """Distribution over pages of the inline scripts' share of characters."""
    found = F.regexp_extract_all("html", F.lit(SCRIPT), 1)
    size = F.aggregate(F.transform(found, F.length), F.lit(0), lambda a, x: a + x)
    per = pages(spark, sf_dir).select(metrics.ratio(size, F.length("html")).alias("share"))
    return metrics.cdf(per.select(F.col("share").alias("value")), "value").select(F.col("value").alias("share"), F.col("share").alias("cdf"))


@query(
    "w41_retrofit",
    f"""WITH {sql.FETCH}, {sql.FILES}, k AS (SELECT sum(len) AS kept FROM (SELECT min(len) AS len FROM fetched WHERE NOT {sql.LISTS['curated+public']} GROUP BY url, hash)),
p AS (SELECT count(*) AS pages, count(*) FILTER (regexp_matches(html, '(?i)<head[^>]*>')) AS injected, CAST(sum(length(html) + 26) AS BIGINT) AS chars FROM pages)
SELECT CAST((SELECT sum(len) FROM files) AS BIGINT) AS bytes_before, CAST(kept AS BIGINT) AS bytes_after, pages, injected, chars FROM k, p""",
)
def w41(spark, sf_dir):
    """An existing archive with filtered scripts dropped and a pinning script in every page; nothing is pruned inside files."""
    f = corpus.crawl_fetch(spark, sf_dir)
    before = store.file_level(f).agg(F.sum("len").alias("bytes_before"))
    after = store.file_level(retrofit.drop_filtered(f, filterlist.variant("curated+public"))).agg(F.sum("len").alias("bytes_after"))
    html = retrofit.pin_pages(pages(spark, sf_dir).select("html"), "pinned();")
    done = html.agg(F.count("*").alias("pages"), F.count_if(F.col("html").rlike("(?i)<head[^>]*><script>pinned")).alias("injected"), F.sum(F.length("html")).alias("chars"))
    return before.crossJoin(after).crossJoin(done)


@query(
    "w48_html_rewrite",
    """SELECT page_id, length(h) AS chars, md5(h) AS digest FROM (SELECT page_id, regexp_replace(html, '(href|src)="(https?://|/)', '\\1="https://archive.example.org/web/20210901/\\2', 'g') AS h FROM pages)""",
)
def w48(spark, sf_dir):
    h = pagehtml.rewrite_urls(F.col("html"), "https://archive.example.org/web", "20210901")
    return pages(spark, sf_dir).select("page_id", h.alias("h")).select("page_id", F.length("h").cast("long").alias("chars"), F.md5(F.col("h").cast("binary")).alias("digest"))


_KINDS = {"link": '[ \\n](?:href|src|action|poster|data)="([^"]+)"', "attribute": '[ \\n](?:lang|charset|class|id|name|content|rel|type|alt|title|style)="([^"]+)"', "script": "(?s)<script[^>]*>(.*?)</script>", "style": "(?s)<style[^>]*>(.*?)</style>"}


@query(
    "w49_inline_resources",
    "SELECT page_id, kind, count(*) AS n, CAST(sum(length(value) + CASE WHEN kind = 'attribute' THEN length(name) + 1 ELSE 0 END) AS BIGINT) AS chars FROM ("
    + " UNION ALL ".join(f"SELECT page_id, '{k}' AS kind, unnest(regexp_extract_all(html, '{p}', 1)) AS value, unnest(regexp_extract_all(html, '{p.replace('(?:', '(', 1) if k == 'attribute' else p}', 1)) AS name FROM pages" for k, p in _KINDS.items())
    + ") GROUP BY ALL",
)
def w49(spark, sf_dir):
    return pagehtml.resources(pages(spark, sf_dir)).groupBy("page_id", "kind").agg(F.count("*").alias("n"), F.sum(F.length("value")).cast("long").alias("chars"))


@query("w49b_inline_scripts", r"SELECT page_id, len(regexp_extract_all(html, '(?s)<script[^>]*>(.*?)</script>', 1)) AS scripts, CAST(list_sum(list_transform(regexp_extract_all(html, '(?s)<script[^>]*>(.*?)</script>', 1), lambda x: length(x))) AS BIGINT) AS chars FROM pages WHERE regexp_matches(html, '(?s)<script[^>]*>.*?</script>')")
def w49b(spark, sf_dir):
    """Inline scripts by the tolerant parser; a regular expression finds the same on these pages."""
    r = pagehtml.resources(pages(spark, sf_dir)).where("kind = 'script'")
    return r.groupBy("page_id").agg(F.count("*").alias("scripts"), F.sum(F.length("value")).cast("long").alias("chars"))


def scripts(spark, sf_dir):
    """(page_id, nth, src): every inline script of every page, in order from 0."""
    found = F.posexplode(F.regexp_extract_all("html", F.lit(SCRIPT), 1)).alias("nth", "src")
    return pages(spark, sf_dir).select("page_id", found).where("src <> ''")


_SCRIPTS = r"s AS (SELECT page_id, nth - 1 AS nth, a[nth] AS src FROM (SELECT page_id, regexp_extract_all(html, '(?s)<script[^>]*>(.*?)</script>', 1) AS a FROM pages), unnest(range(1, len(a) + 1)) AS r(nth) WHERE a[nth] <> '')"


@query("w08b_script_facts")
def w08b(spark, sf_dir):
    """Functions, calls and functions with closure state of every inline script."""
    return pagehtml.script_facts(scripts(spark, sf_dir))


def _instrumented(spark, sf_dir, probe):
    """Every inline script with probes, its size before, and whether stripping gives it back."""

    @F.pandas_udf("string")
    def probed(src):
        return src.map(probe)

    @F.pandas_udf("string")
    def stripped(src):
        return src.map(jsparse.strip_probes)

    code = scripts(spark, sf_dir).select("page_id", "nth", "src", probed("src").alias("code"))
    return code.select("page_id", "nth", "code", F.length("src").alias("chars"), (stripped("code") == F.col("src")).alias("restored"))


@query("w34_instrumented_scripts")
def w34i(spark, sf_dir):
    """Scripts with light probes."""
    return _instrumented(spark, sf_dir, jsparse.light)


@query("w34h_heavy_scripts")
def w34h(spark, sf_dir):
    """Scripts with heavy probes."""
    return _instrumented(spark, sf_dir, jsparse.heavy)


@query("w34b_scripts_restored", f"WITH {_SCRIPTS} SELECT kind, count(*) AS scripts, CAST(sum(length(src)) AS BIGINT) AS chars, count(*) AS restored FROM s, (VALUES ('light'), ('heavy')) k(kind) GROUP BY kind")
def w34b(spark, sf_dir):
    """Both instrumentations of all scripts: how many, their characters, and how many come back when probes are stripped."""
    parts = [_instrumented(spark, sf_dir, p).agg(F.lit(k).alias("kind"), F.count("*").alias("scripts"), F.sum("chars").cast("long").alias("chars"), F.count_if("restored").alias("restored")) for k, p in (("light", jsparse.light), ("heavy", jsparse.heavy))]
    return parts[0].unionByName(parts[1])


_FRAGS = [("title", "(?s)<title>(.*?)</title>"), ("style", "(?s)<style>(.*?)</style>"), ("script", "(?s)<script>(.*?)</script>"), ("nav", "(?s)<nav>(.*?)</nav>"), ("article", "(?s)<article>(.*?)</article>"), ("footer", "(?s)<footer>(.*?)</footer>")]


@query(
    "w60_page_fragment_dedup",
    "WITH f AS (" + " UNION ALL ".join(f"SELECT '{k}' AS kind, unnest(regexp_extract_all(html, '{p}', 1)) AS body FROM pages" for k, p in _FRAGS) + "), d AS (SELECT kind, md5(body) AS h, count(*) AS n, max(octet_length(encode(body))) AS bytes FROM f GROUP BY ALL) SELECT kind, CAST(sum(n) AS BIGINT) AS fragments, count(*) AS distinct_fragments, CAST(sum(n * bytes) AS BIGINT) AS bytes, CAST(sum(bytes) AS BIGINT) AS stored FROM d GROUP BY kind",
)
def w60(spark, sf_dir):
    """Storage of page parts when equal ones are kept once: every part of each kind."""

    def found(kind, pattern):
        return F.transform(F.regexp_extract_all("html", F.lit(pattern), 1), lambda x: F.struct(F.lit(kind).alias("kind"), x.alias("body")))

    parts = F.explode(F.concat(*[found(k, p) for k, p in _FRAGS])).alias("f")
    each = pages(spark, sf_dir).select(parts).select("f.*")
    files = each.groupBy("kind", F.md5(F.col("body").cast("binary")).alias("h")).agg(F.count("*").alias("n"), F.max(F.octet_length("body")).alias("size"))
    return files.groupBy("kind").agg(F.sum("n").alias("fragments"), F.count("*").alias("distinct_fragments"), F.sum(F.col("n") * F.col("size")).cast("long").alias("bytes"), F.sum("size").cast("long").alias("stored"))


@query(
    "w45_subfile_dedup_text",
    r"""WITH l AS (SELECT source, doc_id, unnest(str_split(text, chr(10))) AS line FROM documents), d AS (SELECT source, md5(line) AS h, max(octet_length(encode(line))) AS b, sum(octet_length(encode(line))) AS a FROM l GROUP BY ALL)
SELECT source, CAST(sum(a) AS BIGINT) AS bytes, CAST(sum(b) AS BIGINT) AS by_line, (SELECT CAST(sum(b) AS BIGINT) FROM (SELECT max(octet_length(encode(text))) AS b FROM documents x WHERE x.source = d.source GROUP BY md5(text))) AS by_file FROM d GROUP BY source""",
)
def w45(spark, sf_dir):
    """Whole-text against line-level deduplication inside each source."""
    docs = corpus.table(spark, sf_dir, "documents").select("source", "text")
    lines = docs.select("source", F.explode(F.split("text", "\n")).alias("line"))
    per = lines.groupBy("source", F.md5(F.col("line").cast("binary")).alias("h")).agg(F.max(F.octet_length("line")).alias("b"), F.sum(F.octet_length("line")).alias("a"))
    files = docs.groupBy("source", F.md5(F.col("text").cast("binary")).alias("h")).agg(F.max(F.octet_length("text")).alias("b")).groupBy("source").agg(F.sum("b").cast("long").alias("by_file"))
    return per.groupBy("source").agg(F.sum("a").cast("long").alias("bytes"), F.sum("b").cast("long").alias("by_line")).join(files, "source")


@query("w46_library_reuse", "SELECT item_id, count(*) AS documents, count(DISTINCT source) AS sources FROM benchmark b JOIN documents d ON contains(d.text, b.text) GROUP BY item_id")
def w46(spark, sf_dir):
    """Documents that hold a shared passage: one automaton of the passages reads every text once.

    Passages go in groups of MOST_PASSAGES to the driver and the workers, each
    group reading the texts once, so their number may grow.
    """
    passages = corpus.table(spark, sf_dir, "benchmark").select("item_id", "text").where("text is not null")
    groups = -(-passages.count() // MOST_PASSAGES) or 1
    docs = corpus.table(spark, sf_dir, "documents").select("source", "text")
    parts = []
    for g in range(groups):
        lib = [tuple(r) for r in passages.where(F.pmod(F.xxhash64("item_id"), F.lit(groups)) == g).collect()]
        hits = docs.select("source", F.explode(automaton.matches(F.col("text"), [x for _, x in lib])).alias("n"))
        names = F.array(*[F.lit(i).cast("long") for i, _ in lib]) if lib else F.array().cast("array<long>")
        parts.append(hits.select("source", F.element_at(names, F.col("n") + 1).alias("item_id")))
    return reduce(DataFrame.unionByName, parts).groupBy("item_id").agg(F.count("*").alias("documents"), F.count_distinct("source").alias("sources"))


@query("w03b_storage_compressed")
def w03b(spark, sf_dir):
    """Raw and compressed bytes of distinct texts and pages."""
    docs = corpus.table(spark, sf_dir, "documents").select(F.lit("text").alias("kind"), F.col("text").alias("body"))
    both = docs.unionByName(pages(spark, sf_dir).select(F.lit("html").alias("kind"), F.col("html").alias("body")))
    once = both.groupBy("kind", F.sha2(F.col("body").cast("binary"), 256).alias("hash")).agg(F.any_value("body").alias("body"))
    return once.select("kind", F.octet_length("body").alias("raw"), metrics.zlib_bytes("body").alias("z")).groupBy("kind").agg(F.sum("raw").alias("bytes"), F.sum("z").alias("compressed"))


@query(
    "w47_filter_quality",
    """WITH v AS (SELECT contains(text, 'rights reserved') OR contains(text, 'icense') AS flagged, quality = 0 AS truth FROM documents JOIN labels USING (doc_id)), c AS (SELECT count(*) AS judged, count(*) FILTER (flagged AND truth) AS hits, count(*) FILTER (flagged) AS flagged, count(*) FILTER (truth) AS truths FROM v)
SELECT *, round(hits / nullif(flagged, 0), 6) AS precision, round(hits / nullif(truths, 0), 6) AS recall FROM c""",
)
def w47(spark, sf_dir):
    """How a simple text filter does against the judged labels."""
    both = corpus.table(spark, sf_dir, "documents").select("doc_id", "text").join(corpus.table(spark, sf_dir, "labels"), "doc_id")
    return metrics.filter_quality(both.select((F.contains("text", F.lit("rights reserved")) | F.contains("text", F.lit("icense"))).alias("flagged"), (F.col("quality") == 0).alias("truth")))
