"""A training corpus from raw documents: language ID, exact and near deduplication, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written
as Parquet and read again as the next one's docs. All but the last return the
columns of documents, further columns with clashing names among them, as they
are; an empty table stays an empty one. Rows without an identifier and rows that
repeat one are documents of their own everywhere but in near_dedup.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from leanarchive.llm import exact_dedup, language_id, mixing, near_dedup, packing
from leanarchive.llm.tables import passing, release, table, written


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a language; texts that are null or without letters, or that fit no learned language, go. Equal texts fare alike."""
    return language_id.drop_unreadable(docs, language_id.fit(docs))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row with the largest identifier stays; one of them where that repeats, and one where none has an identifier."""
    return exact_dedup.drop_copies(docs, keep="largest")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked at 0.8 shingle similarity, directly or through others, the one with the smallest identifier stays.

    Rows without identifier stay; rows that repeat one stay or go together.
    """
    return near_dedup.drop_near_copies(docs, percent=80)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in the mix, a row for each copy of which a part stands before the cut; texts without words go. Ties in virtual time go by source and place."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in bins; two copies of a text never share one. Ties of size go by identifier, then by text."""
    return packing.pack(docs)


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: Stages that learn, link and pack can't be said in SQL; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn. Once a stage's table is written, what it wrote on the way and the table before are deleted."""
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        with passing(spark) as kept:
            docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
            kept.append(docs)
        if before is not None:
            release(before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
