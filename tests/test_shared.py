"""Tables written between steps."""

from pathlib import Path

from leanarchive.sources.shared import forget, passing, release, shared_folder, written


def test_written_tables_survive_and_can_be_forgotten(spark):
    forget(spark)
    before = set(Path(shared_folder(spark).removeprefix("file:")).iterdir())
    df = written(spark.range(5), "numbers")
    assert sorted(r["id"] for r in df.collect()) == [0, 1, 2, 3, 4] and df.dtypes == [("id", "bigint")]
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"
    new = set(Path(shared_folder(spark).removeprefix("file:")).iterdir()) - before
    assert len(new) == 1 and forget(spark) == 1 and not next(iter(new)).exists()
    gone = written(spark.range(100), "small")
    assert len(list(Path(gone._written_to.removeprefix("file:")).glob("*.parquet"))) >= 1
    release(gone)
    assert not Path(gone._written_to.removeprefix("file:")).exists() and forget(spark) == 0
    empty = written(spark.range(0), "none")
    assert empty.count() == 0


def test_a_block_deletes_what_it_does_not_keep(spark):
    forget(spark)
    there = lambda df: Path(df._written_to.removeprefix("file:")).exists()
    with passing(spark) as outer:
        with passing(spark) as kept:
            step, result = written(spark.range(3), "step"), written(spark.range(4), "result")
            gone = written(spark.range(2), "gone")
            release(gone)
            kept.append(result)
        assert not there(step) and there(result) and result.count() == 4
        other = written(spark.range(5), "other")
        outer.append(other)
    assert not there(result) and there(other)
    try:
        with passing(spark):
            failed = written(spark.range(6), "failed")
            raise ValueError
    except ValueError:
        assert not there(failed)
    assert forget(spark) == 1
