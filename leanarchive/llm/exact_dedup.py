"""Exact deduplication by content sort.

Sampled splitters range-partition the normalised texts, an external sort puts
equal texts next to each other, and neighbours are compared in full; one row
of each run stays. Spark's range exchange samples the splitters, and a window
over the sorted text is the neighbour comparison: it needs no second exchange
because the range partitioning already keeps a text's rows together.

A text that makes up more than `hot_share` of all rows would fill one range.
Such texts (fewer than 1 / hot_share of them, found by a pre-aggregated count
of 64-bit hashes) are instead combined on the map side, and their few totals
are broadcast back to their rows by digest.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.llm.tables import fresh


#: Splitters are a text's first characters and its hash, so that what the driver samples stays small however long texts are.
SPLITTER_CHARS = 16


def hot_hashes(hashed: DataFrame, column: str, share: float) -> list[int]:
    """Hashes that more than `share` of all rows have: fewer than 1 / share values."""
    counts = hashed.groupBy(column).agg(F.count("*").alias("n"))
    total = hashed.count()
    rows = counts.where(F.col("n") > max(16, int(share * total))).orderBy(F.desc("n")).limit(int(1 / share)).collect()
    return [r[0] for r in rows]


def _hot_groups(rows: DataFrame, own: list[str], norm: str, id_col: str, keep: str, names: tuple[str, str, str]) -> DataFrame:
    """rows (columns `own` and norm, of few different texts) with keep_id, group_size and kept, without gathering a text's rows.

    Where several rows of a text have the identifier that stays, equal ones are
    counted together, and the first of the kind with the least hash of all
    columns stays: which row that is depends on no row's place.
    """
    keep_id, size, kept = names
    digest, best, n_best, h1, h2, one, copies, nth, least = fresh(rows.select("*", *[F.lit(0).alias(x) for x in names]), *"digest best n_best h1 h2 one copies nth least".split())
    own_id, same = F.col(id_col), F.col(id_col).eqNullSafe(F.col(keep_id))
    pick = F.min(own_id) if keep == "smallest" else F.max(own_id)
    ends = F.min(F.struct(own_id.isNull(), own_id, F.col(size).alias(n_best))) if keep == "smallest" else F.max(F.struct(own_id.isNotNull(), own_id, F.col(size).alias(n_best)))
    marked = rows.withColumn(digest, F.sha2(F.col(norm).cast("binary"), 256))
    per_id = rows.groupBy(norm, id_col).agg(F.count(F.lit(1)).alias(size))
    named = per_id.groupBy(norm).agg(pick.alias(keep_id), F.sum(size).alias(size), ends.alias(best))
    # a row for each hot text: fewer than 1 / hot_share
    totals = named.select(F.sha2(F.col(norm).cast("binary"), 256).alias(digest), keep_id, F.col(size).cast("long").alias(size), F.col(best)[n_best].alias(n_best))
    joined = marked.join(F.broadcast(totals), digest)
    sure = joined.where(~same | (F.col(n_best) == 1)).withColumn(kept, same)
    hashed = joined.where(same & (F.col(n_best) > 1)).withColumns({h1: F.xxhash64(*own), h2: F.xxhash64(F.lit(1), *own)})
    kinds = hashed.groupBy(digest, h1, h2).agg(F.any_value(F.struct(*own, norm, keep_id, size)).alias(one), F.count(F.lit(1)).alias(copies))
    firsts = hashed.groupBy(digest).agg(F.min(F.struct(h1, h2)).alias(least))
    again = kinds.join(F.broadcast(firsts), digest).withColumn(nth, F.explode(F.sequence(F.lit(1).cast("long"), F.col(copies))))
    again = again.select(f"{one}.*", ((F.struct(h1, h2) == F.col(least)) & (F.col(nth) == 1)).alias(kept))
    columns = [*own, norm, keep_id, size, kept]
    return sure.select(columns).unionByName(again.select(columns))


def exact_groups(
    docs: DataFrame,
    text: str = "text",
    id_col: str = "doc_id",
    keep: str = "smallest",
    normalise: Callable[[Column], Column] | None = None,
    hot_share: float = 0.001,
    names: tuple[str, str, str, str] = ("keep_id", "group_size", "kept", "text_sha256"),
) -> DataFrame:
    """docs with keep_id, group_size, kept and text_sha256.

    keep: "smallest" or "largest" identifier of equal texts stays. Null texts
    count as empty and so form one group. Exactly one row of a group is kept,
    also where rows repeat both text and identifier; null identifiers are never
    keep_id while another is there. An empty table gives
    an empty result. Own columns of docs keep their names; `names` that clash
    with them get a leading underscore.
    """
    pick = F.min if keep == "smallest" else F.max
    norm, h, head = fresh(docs, "norm_text", "norm_hash", "norm_head")
    keep_id, size, kept, sha = fresh(docs, *names)
    value = F.coalesce(F.col(text), F.lit(""))
    keyed = docs.withColumn(norm, normalise(value) if normalise else value)
    hashed = keyed.select(F.xxhash64(norm).alias(h))
    hot = hot_hashes(hashed, h, hot_share)

    def finish(df: DataFrame) -> DataFrame:
        return df.withColumn(sha, F.sha2(F.col(norm).cast("binary"), 256)).select(*docs.columns, keep_id, size, kept, sha)

    run = W.partitionBy(head, h, norm)
    first = F.col(id_col).asc_nulls_last() if keep == "smallest" else F.col(id_col).desc_nulls_last()
    cold_rows = keyed.where(~F.xxhash64(norm).isin(hot)) if hot else keyed
    split = cold_rows.withColumn(head, F.substring(norm, 1, SPLITTER_CHARS)).withColumn(h, F.xxhash64(norm))
    cold = split.repartitionByRange(F.col(head), F.col(h)).withColumn(keep_id, pick(id_col).over(run)).withColumn(size, F.count(F.lit(1)).over(run)).withColumn(kept, F.row_number().over(run.orderBy(first)) == 1)
    out = finish(cold)
    if hot:
        out = out.unionByName(finish(_hot_groups(keyed.where(F.xxhash64(norm).isin(hot)), docs.columns, norm, id_col, keep, (keep_id, size, kept))))
    return out


def drop_copies(docs: DataFrame, keep: str = "largest", **options) -> DataFrame:
    """The rows that stay, with the columns of docs."""
    (kept,) = fresh(docs, "kept")
    return exact_groups(docs, keep=keep, **options).where(F.col(kept)).select(*docs.columns)
