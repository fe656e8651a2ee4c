"""Line deduplication with a fixed-depth log-template tree.

A line's path in the tree is its token count and its first tokens, with
variable-looking tokens (any digit) generalised. Inside a leaf, a position
that takes more than `max_children` different tokens is a variable field. The
line's template is its tokens with fields generalised; if too few tokens stay
constant, the leaf doesn't describe the line, and its masked line stands for
itself. Templates seen in at least `min_docs` documents are boilerplate.

Only lines whose leaf at least `min_docs` documents have go further than a
small aggregate of leaf hashes, so most prose is never compared.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from leanarchive.llm.tables import passing, written

FIELD = "<*>"
SPACE, TOKEN_CHAR = r"[\x20\x09-\x0D]", r"[^\x20\x09-\x0D]"
TOKEN = TOKEN_CHAR + "+"


def tokens_of(line: Column) -> Column:
    return F.filter(F.split(line, SPACE + "+"), lambda t: t != "")


def masked(tokens: Column) -> Column:
    return F.transform(tokens, lambda t: F.when(t.rlike("[0-9]"), F.lit(FIELD)).otherwise(t))


def split_lines(docs: DataFrame) -> DataFrame:
    """docs with a row per line: line_no (from 0) and line instead of text."""
    other = [c for c in docs.columns if c != "text"]
    return docs.select(*other, F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("line_no", "line"))


def with_leaf(lines: DataFrame, depth: int) -> DataFrame:
    """Lines that have a token, with their leaf: a hash of token count and masked leading tokens."""
    lead = F.regexp_extract("line", rf"^{SPACE}*({TOKEN}(?:{SPACE}+{TOKEN}){{0,{depth - 1}}})", 1)
    lead = F.regexp_replace(F.regexp_replace(lead, rf"{SPACE}+", " "), rf"{TOKEN_CHAR}*[0-9]{TOKEN_CHAR}*", FIELD)
    return lines.withColumn("lead", lead).where("lead <> ''").withColumn("leaf", F.xxhash64(F.regexp_count("line", F.lit(TOKEN)), "lead")).drop("lead")


def _in_many(rows: DataFrame, key: str, min_docs: int) -> DataFrame:
    """The keys of rows that at least min_docs documents have."""
    return rows.select(key, "doc_id").distinct().groupBy(key).agg(F.count("doc_id").alias("docs")).where(F.col("docs") >= min_docs).select(key)


def recurring_lines(docs: DataFrame, depth: int = 4, max_children: int = 8, min_constant: float = 0.6, min_docs: int = 3) -> DataFrame:
    """(doc_id, dropped array<int>): the numbers of the lines, from 0, that recurring templates make.

    Leaves travel as hashes with line numbers; texts move once, to meet the
    numbers of their lines in shared leaves. Both joins of texts are merge
    joins at every size: the other side grows with the documents. What lines
    meet by leaf or template is written first: both sides then come from plain
    exchanges, and Spark splits the hot ones.
    """
    docs = docs.where(F.col("doc_id").isNotNull())
    with passing(docs.sparkSession) as kept:
        leaves = written(with_leaf(split_lines(docs), depth).select("leaf", "doc_id", "line_no"), "leaves")
        shared = written(_in_many(leaves, "leaf", min_docs), "shared-leaves")
        numbers = leaves.join(shared, "leaf").groupBy("doc_id").agg(F.collect_set("line_no").alias("near"))
        near = with_leaf(split_lines(docs.join(numbers.hint("merge"), "doc_id")).where(F.array_contains("near", F.col("line_no"))).drop("near"), depth)
        near = written(near.select("doc_id", "line_no", "line", "leaf"), "shared-lines")
        tokens = near.select("leaf", masked(tokens_of(F.col("line"))).alias("tokens")).distinct()
        seen = tokens.select("leaf", F.posexplode("tokens").alias("at", "token")).where(F.col("at") >= depth).distinct()
        fields = seen.groupBy("leaf", "at").agg(F.count("*").alias("n")).where(F.col("n") > max_children).groupBy("leaf").agg(F.collect_list("at").alias("fields"))
        joined = near.join(written(fields, "fields"), "leaf", "left").withColumn("tokens", masked(tokens_of(F.col("line")))).withColumn("fields", F.coalesce("fields", F.array().cast("array<int>")))
        general = F.transform("tokens", lambda t, i: F.when(F.array_contains(F.col("fields"), i), F.lit(FIELD)).otherwise(t))
        joined = joined.withColumn("general", general)
        constant = F.size(F.filter("general", lambda t: t != FIELD))
        template = F.when(constant >= min_constant * F.size("tokens"), F.concat_ws(" ", "general")).otherwise(F.concat_ws(" ", "tokens"))
        typed = written(joined.select("doc_id", "line_no", F.unhex(F.md5(template.cast("binary"))).alias("template")), "line-templates")
        recurring = written(_in_many(typed, "template", min_docs), "recurring-templates")
        dropped = written(typed.join(recurring, "template").groupBy("doc_id").agg(F.array_sort(F.collect_set("line_no")).alias("dropped")), "recurring-lines")
        kept.append(dropped)
    return dropped


def drop_recurring(docs: DataFrame, **options) -> DataFrame:
    """docs (doc_id, text) with kept_text, n_lines and n_dropped.

    Lines are parts between line feeds. Null and empty texts have no lines and
    keep their text; blank lines are never templates. A template's documents
    are distinct identifiers, so repeated rows of one document don't make it
    recur; rows without identifier keep all lines. Rows that repeat an
    identifier are each cut at the same line numbers.
    """
    base = docs.select("doc_id", "text")
    marks = recurring_lines(base, **options).withColumnRenamed("doc_id", "marked_id")
    joined = base.join(marks.hint("merge"), F.col("doc_id") == F.col("marked_id"), "left").withColumn("dropped", F.coalesce("dropped", F.array().cast("array<int>")))
    parts = F.split("text", "\n")
    kept = F.concat_ws("\n", F.filter(parts, lambda line, i: ~F.array_contains(F.col("dropped"), i)))
    return joined.select(
        "doc_id",
        "text",
        F.when(F.size("dropped") == 0, F.col("text")).otherwise(kept).alias("kept_text"),
        F.when(F.coalesce(F.length("text"), F.lit(0)) == 0, F.lit(0)).otherwise(F.size(parts)).cast("long").alias("n_lines"),
        F.size("dropped").cast("long").alias("n_dropped"),
    )
