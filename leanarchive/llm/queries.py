"""The registered queries of this subpackage, and their SQL where DuckDB can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leanarchive.llm import exact_dedup, language_id, line_templates, mixing, near_dedup, packing, secrets, suffix_dedup, topk, toxicity
from leanarchive.llm.tables import crc_held_out, table


def op1_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"))


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_groups(table(spark, sf_dir, "documents"), percent=85)


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return exact_dedup.exact_groups(docs, keep="largest").select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    named = language_id.identify(docs.select("doc_id", "text"), language_id.fit(docs))
    return named.select("doc_id", crc_held_out("doc_id").alias("held_out"), "lang_pred", "score")


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", crc_held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    def listed(spans):
        return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))

    def number(kind):
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    found = secrets.find_secrets(table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"].isin(*secrets.BASE))
    return found.select("doc_id", *[number(k) for k in secrets.BASE], F.sha2(listed(base).cast("binary"), 256).alias("base_sha256"), listed("spans").alias("spans"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = line_templates.drop_recurring(table(spark, sf_dir, "documents"))
    return cut.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("kept_text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_topk": op1_topk,
    "op2_near_dedup": op2_near_dedup,
    "op3_packing": op3_packing,
    "op4_mixing": op4_mixing,
    "op5_language_id": op5_language_id,
    "op6_exact_dedup": op6_exact_dedup,
    "op7_suffix_dedup": op7_suffix_dedup,
    "op8_toxicity": op8_toxicity,
    "op9_secrets": op9_secrets,
    "op10_line_dedup": op10_line_dedup,
}

ORACLES: dict[str, str] = {
    "op1_topk": """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 64)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(q.v, c.v) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v) WHERE q.vec_id % 20 = 0),
ranked AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM scored)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
""",
    "op2_near_dedup": r"""
WITH RECURSIVE worded AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words
  FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, array_to_string(words[i:i + 4], ' ') AS shingle
  FROM worded, unnest(range(1, greatest(len(words) - 4, least(len(words), 1)) + 1)) AS r(i)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
sized AS (SELECT doc_id, n, shingle FROM shingles JOIN sizes USING (doc_id)),
links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM sized a JOIN sized b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 85 * (any_value(a.n) + any_value(b.n) - count(*))),
reach AS (
  SELECT doc_id, doc_id AS root FROM documents
  UNION SELECT links.b, reach.root FROM reach JOIN links ON links.a = reach.doc_id WHERE reach.root < links.b),
roots AS (SELECT doc_id, min(root) AS component_id FROM reach GROUP BY doc_id)
SELECT doc_id, coalesce(n, 0) AS n_shingles, component_id, doc_id = component_id AS kept
FROM documents JOIN roots USING (doc_id) LEFT JOIN sizes USING (doc_id)
""",
    "op4_mixing": r"""
WITH sized AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         md5(concat_ws(':', '42', CAST(doc_id AS VARCHAR), text)) AS h
  FROM documents),
per AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
numbered AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS no FROM per),
weighted AS (SELECT *, [5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE][((no - 1) % 3 + 1)::INT] AS weight FROM numbered),
ordered AS (SELECT *, row_number() OVER (ORDER BY source_size / weight, source NULLS LAST) AS nth FROM weighted),
levels AS (
  SELECT a.source, a.no, a.source_size, a.weight, a.nth,
         (1.5::DOUBLE * (SELECT sum(source_size) FROM per)::DOUBLE
          - 2.0::DOUBLE * coalesce((SELECT sum(b.source_size) FROM ordered b WHERE b.nth < a.nth), 0)::DOUBLE)
         / (SELECT sum(b.weight) FROM ordered b WHERE b.nth >= a.nth) AS level
  FROM ordered a),
capped AS (SELECT arg_min(level, nth) AS level FROM levels WHERE level * weight <= 2.0::DOUBLE * source_size),
targets AS (
  SELECT source, no, source_size, least(2.0::DOUBLE * source_size, coalesce((SELECT level FROM capped) * weight, 2.0::DOUBLE * source_size)) AS target FROM levels),
queue AS (
  SELECT *, row_number() OVER () AS r, CAST(sum(size) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS UNBOUNDED PRECEDING) AS BIGINT) - size AS start FROM sized),
placed AS (SELECT q.r, q.doc_id, q.size, q.start, t.no, t.source_size, t.target FROM queue q JOIN targets t ON q.source IS NOT DISTINCT FROM t.source),
parts AS (
  SELECT r, no, start, copy, part, least(256, size - part * 256) AS words,
         (start + copy * source_size + part * 256 + least(256, size - part * 256)) / target AS finish
  FROM placed, (VALUES (0), (1)) AS c(copy), unnest(range(0, (size + 255) // 256)) AS p(part)),
mixed AS (SELECT r, words, sum(words) OVER (ORDER BY finish, no, start, copy, part ROWS UNBOUNDED PRECEDING) - words AS before FROM parts),
given AS (SELECT r, sum(greatest(0, least(words, floor(1.5::DOUBLE * (SELECT sum(source_size) FROM per)::DOUBLE)::BIGINT - before))) AS taken FROM mixed GROUP BY r)
SELECT doc_id, size, source_size, target, CAST(coalesce(taken, 0) AS BIGINT) AS taken FROM placed LEFT JOIN given USING (r)
""",
    "op6_exact_dedup": """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
       doc_id IS NOT DISTINCT FROM max(doc_id) OVER same AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
""",
    "op7_suffix_dedup": r"""
WITH bytes AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS b, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n_bytes FROM documents),
strings AS (SELECT doc_id, i, substr(b, 2 * i + 1, 200) AS s FROM bytes, unnest(range(0, n_bytes - 99)) AS r(i)),
later AS (SELECT doc_id, i FROM strings QUALIFY row_number() OVER (PARTITION BY s ORDER BY doc_id, i) > 1),
starts AS (SELECT *, coalesce(i - lag(i) OVER per > 100, true) AS opens FROM later WINDOW per AS (PARTITION BY doc_id ORDER BY i)),
numbered AS (SELECT doc_id, i, sum(opens::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS UNBOUNDED PRECEDING) AS run FROM starts),
runs AS (SELECT doc_id, run, min(i) AS first, max(i) + 100 AS past FROM numbered GROUP BY doc_id, run),
gaps AS (
  SELECT doc_id, past AS first, lead(first) OVER (PARTITION BY doc_id ORDER BY run) AS past FROM runs
  UNION ALL SELECT doc_id, 0, min(first) FROM runs GROUP BY doc_id
  UNION ALL SELECT doc_id, 0, NULL FROM bytes ANTI JOIN runs USING (doc_id)),
kept AS (
  SELECT doc_id, sha256(unhex(string_agg(substr(b, 2 * first + 1, 2 * (coalesce(past, n_bytes) - first)), '' ORDER BY first))) AS kept_sha256
  FROM gaps JOIN bytes USING (doc_id) GROUP BY doc_id),
removed AS (SELECT doc_id, sum(past - first) AS n_removed, count(*) AS n_spans FROM runs GROUP BY doc_id)
SELECT doc_id, n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans, kept_sha256
FROM bytes JOIN kept USING (doc_id) LEFT JOIN removed USING (doc_id)
""",
    "op10_line_dedup": r"""
WITH parts AS (SELECT doc_id, text, str_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
each AS (
  SELECT doc_id, i - 1 AS line_no,
         list_transform(list_filter(regexp_split_to_array(lines[i], '[\x20\x09-\x0D]+'), lambda t: t <> ''),
                        lambda t: CASE WHEN regexp_matches(t, '[0-9]') THEN '<*>' ELSE t END) AS tokens
  FROM parts, unnest(range(1, len(lines) + 1)) AS r(i)),
lines AS (SELECT *, md5(concat(len(tokens), ' ', array_to_string(tokens[1:4], ' '))) AS leaf FROM each WHERE len(tokens) > 0),
shared AS (SELECT leaf FROM lines GROUP BY leaf HAVING count(DISTINCT doc_id) >= 3),
near AS (SELECT * FROM lines SEMI JOIN shared USING (leaf)),
seen AS (SELECT DISTINCT leaf, j AS pos, tokens[j] AS token FROM near, unnest(range(1, len(tokens) + 1)) AS r(j)),
many AS (SELECT leaf, pos FROM seen GROUP BY leaf, pos HAVING count(*) > 8),
fields AS (SELECT leaf, list(pos) AS fields FROM many GROUP BY leaf),
general AS (
  SELECT doc_id, line_no, tokens,
         list_transform(range(1, len(tokens) + 1), lambda j: CASE WHEN j > 4 AND coalesce(list_contains(fields, j), false) THEN '<*>' ELSE tokens[j] END) AS general
  FROM near LEFT JOIN fields USING (leaf)),
typed AS (
  SELECT doc_id, line_no,
         array_to_string(CASE WHEN len(list_filter(general, lambda t: t <> '<*>')) >= 0.6 * len(tokens) THEN general ELSE tokens END, ' ') AS template
  FROM general),
recurring AS (SELECT template FROM typed GROUP BY template HAVING count(DISTINCT doc_id) >= 3),
marks AS (SELECT doc_id, list(DISTINCT line_no) AS dropped FROM typed SEMI JOIN recurring USING (template) GROUP BY doc_id)
SELECT doc_id, CAST(CASE WHEN coalesce(text, '') = '' THEN 0 ELSE len(lines) END AS BIGINT) AS n_lines,
       CAST(coalesce(len(dropped), 0) AS BIGINT) AS n_dropped,
       sha256(array_to_string(list_transform(list_filter(range(1, len(lines) + 1), lambda i: NOT coalesce(list_contains(dropped, i - 1), false)), lambda i: lines[i]), chr(10))) AS kept_sha256
FROM parts LEFT JOIN marks USING (doc_id)
""",
}
