"""Reading the given tables, and clash-free column names."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from leanarchive.sources.shared import passing, release, written  # noqa: F401

#: One word: a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that df doesn't have, whatever their case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"
MOST_BATCH_BYTES = 8 << 20


def map_arrow(df: DataFrame, run: Callable, schema: str | StructType) -> DataFrame:
    """df.mapInArrow(run, schema) with batches of at most about 8 MB.

    The limit is a runtime setting that Spark reads when the plan runs, so it
    is lowered in the session and stays; a lower one is left alone. Long texts
    would otherwise fill batches of 64 MB on both sides of each Python worker.
    """
    spark = df.sparkSession
    now = spark.conf.get(BATCH_BYTES).lower().rstrip("b")
    size = int(now) if now.isdigit() else 0
    if not 0 < size <= MOST_BATCH_BYTES:
        spark.conf.set(BATCH_BYTES, str(MOST_BATCH_BYTES))
    return df.mapInArrow(run, schema)


def crc_held_out(column: str | Column) -> Column:
    """True where crc32 of the identifier as text leaves 1 modulo 3 (null: false)."""
    col = F.col(column) if isinstance(column, str) else column
    return F.coalesce(F.crc32(col.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


#: Bits of the table that `among` broadcasts, at most: 8 MB.
MOST_BITS = 1 << 26


def among(df: DataFrame, key: str, keys: DataFrame, name: str | None = None, inside: bool = True) -> DataFrame:
    """Rows of df whose key may be among those of keys (column name, written), or with inside false all others; null is never among them.

    A bit for each hash of a key says so, 16 bits a key up to MOST_BITS: none
    that is there is missed, and a few that aren't pass. For joins of wide rows
    with few keys, whose other rows then aren't shuffled.
    """
    spark, name = df.sparkSession, name or key
    bits = min(MOST_BITS, max(64, 1 << (16 * keys.count()).bit_length()))

    def place(column: Column) -> Column:
        return F.pmod(F.xxhash64(column.cast("long")), F.lit(bits))

    at = keys.where(F.col(name).isNotNull()).select(place(F.col(name)).alias("at"))
    rows = at.groupBy(F.expr("at div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 64 as int))")).alias("bits")).toArrow()
    words = np.zeros(bits // 64, dtype=np.int64)
    words[rows["word"].to_numpy()] = rows["bits"].to_numpy()
    (held,) = fresh(df, "held")
    table = F.broadcast(spark.createDataFrame(pa.table({held: pa.array([words])})))
    own = place(df[key])
    bit = F.getbit(F.get(F.col(held), F.floor(own / 64).cast("int")), (own % 64).cast("int")) == 1
    found = F.coalesce(df[key].isNotNull() & bit, F.lit(False))
    return df.join(table, found if inside else ~found, "left_semi")
