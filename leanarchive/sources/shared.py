"""Tables written between steps of iterative plans."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

#: Runtime setting under which Spark deletes an execution's shuffle files when it ends.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Written tables get partitions of about this size, so a small one is one file.
PARTITION = "32m"
_EVEN = {
    "spark.sql.adaptive.coalescePartitions.parallelismFirst": "false",
    "spark.sql.adaptive.advisoryPartitionSizeInBytes": PARTITION,
    CLEAN: "true",
}

_written: list[str] = []
#: Paths written in the innermost `passing` block of this thread.
_made: ContextVar[list[str] | None] = ContextVar("made", default=None)


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where it is unset, a temporary folder if the master is local, as in tests; else an error."""
    own = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not own:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        own = found.get() if found.isDefined() else None
    if not own:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise RuntimeError(f"spark.checkpoint.dir must name a folder that driver and executors of {master} share")
        own = tempfile.mkdtemp(prefix="leanarchive-")
        spark.sparkContext.setCheckpointDir(own)
    return own.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """df written as Parquet into the shared folder and read again.

    This cuts lineage, and what is written outlives executors. Spark deletes
    the shuffle files of the write when it ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    before = {key: spark.conf.get(key, None) for key in _EVEN}
    try:
        for key, value in _EVEN.items():
            spark.conf.set(key, value)
        _written.append(path)
        if (made := _made.get()) is not None:
            made.append(path)
        df.write.parquet(path)
    finally:
        for key, value in before.items():
            if value is None:
                spark.conf.unset(key)
            else:
                spark.conf.set(key, value)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def _delete(spark: SparkSession, path: str) -> bool:
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    return bool(there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True))


def release(df: DataFrame) -> None:
    """Deletes a table that `written` returned, once nothing that reads it will run again."""
    path = df._written_to
    _written.remove(path)
    _delete(df.sparkSession, path)


@contextmanager
def passing(spark: SparkSession) -> Iterator[list[DataFrame]]:
    """A block whose written tables are deleted at its end, all but those that it puts into the yielded list.

    For steps whose result is written: plans that read the other tables can't
    run again. Blocks nest, and tables of other threads are left alone.
    """
    kept: list[DataFrame] = []
    made, outer = [], _made.get()
    token = _made.set(made)
    try:
        yield kept
    finally:
        _made.reset(token)
        stay = {df._written_to for df in kept}
        for path in made:
            if path in stay:
                if outer is not None:
                    outer.append(path)
            elif path in _written:
                _written.remove(path)
                _delete(spark, path)


def forget(spark: SparkSession) -> int:
    """Deletes the tables that `written` has made in this process and says how many; plans that read them can't run again."""
    n = 0
    while _written:
        n += _delete(spark, _written.pop())
    return n
