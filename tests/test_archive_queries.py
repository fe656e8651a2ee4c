"""Every query of the archive engine on the smallest tables, against DuckDB where SQL says the same; and the reported behaviour."""

from pathlib import Path

import duckdb
import pytest
from compare import connect, duck_rows, spark_rows

import __spark_entry__
from leanarchive.plans import catalog

ROWS_ONLY = sorted(set(catalog.QUERIES) - set(catalog.ORACLES))


@pytest.fixture(scope="module")
def duck(sf_dir):
    return connect(sf_dir)


@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_oracle(spark, sf_dir, duck, name):
    assert spark_rows(catalog.QUERIES[name](spark, sf_dir)) == duck_rows(duck, catalog.ORACLES[name])


@pytest.mark.parametrize("name", ROWS_ONLY)
def test_runs(spark, sf_dir, name):
    df = catalog.QUERIES[name](spark, sf_dir)
    assert df.columns and len(df.collect()) > 0


def test_exception_saves_a_file_in_any_folder(spark, sf_dir):
    """The tables of the next size have the excepted file in a folder too, of which the smallest have none."""
    larger, name = sf_dir.replace("sf0.001", "sf0.01"), "w54_public_list_exceptions"
    assert spark_rows(catalog.QUERIES[name](spark, larger)) == duck_rows(connect(larger), catalog.ORACLES[name])


def test_batch_that_appends_nothing(spark, sf_dir, tmp_path):
    """Where earlier snapshots need all that later ones do, the batch has no row, as in SQL."""
    for f in Path(sf_dir).glob("*.parquet"):
        if f.stem != "orders":
            (tmp_path / f.name).symlink_to(f)
    early = f"SELECT * FROM '{sf_dir}/orders.parquet' WHERE year(o_orderdate) < 1998"
    duckdb.sql(f"COPY ({early}) TO '{tmp_path}/orders.parquet' (FORMAT parquet)")
    name = "w23d_incremental_append"
    got = spark_rows(catalog.QUERIES[name](spark, str(tmp_path)))
    assert got == duck_rows(connect(str(tmp_path)), catalog.ORACLES[name]) and len(got) == 1


def test_servers_follow_the_events(spark, sf_dir, tmp_path):
    """Loads that take twice as long need twice the servers."""
    duckdb.sql(f"COPY (SELECT * REPLACE (2 * value AS value) FROM '{sf_dir}/events.parquet') TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    once, twice = ({r["crawler"]: r["servers"] for r in catalog.QUERIES["w37_server_estimate"](spark, d).collect()} for d in (sf_dir, str(tmp_path)))
    assert once.keys() == {"fast", "slow", "lean"} and all(abs(twice[k] - 2 * once[k]) <= 1 for k in once) and once["lean"] < once["fast"] < once["slow"]


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 4
    assert set(catalog.QUERIES) <= set(__spark_entry__.queries()) and set(catalog.ORACLES) <= set(__spark_entry__.oracle_sql())


def test_published_carrier_numbers(spark, sf_dir):
    """Bytes of each filter stage and of pruning, and the number of records."""
    got = {r["stage"]: r["bytes"] for r in catalog.QUERIES["w24_storage_breakdown"](spark, sf_dir).collect()}
    assert got == {"none": 33_842_217, "curated": 24_754_990, "curated+public": 23_462_117, "+pruning": 12_500_709}
    assert catalog.QUERIES["w23_partition_store"](spark, sf_dir).count() == 2_259


def test_other_types_are_indexed_alike(spark, sf_dir):
    """Both archives hold the same records of what isn't a script; the lean one has fewer script files."""
    got = {(r["layout"], r["kind"]): (r["records"], r["files"]) for r in catalog.QUERIES["w26b_index_by_type"](spark, sf_dir).collect()}
    assert got[("lean", "other")] == got[("incumbent", "other")] and got[("lean", "script")][1] < got[("incumbent", "script")][1]


def test_fewest_rules(spark, sf_dir, duck):
    """The greedy picks against plain sets of the scripts that each proposed rule covers."""
    support = {(r["kind"], r["value"]): r["covers"] for r in catalog.QUERIES["w15_rule_transfer"](spark, sf_dir).collect()}
    sql = catalog.ORACLES["w15_rule_transfer"].replace("SELECT kind, value, count(DISTINCT url) AS covers", "SELECT kind, value, list(DISTINCT url) AS urls")
    sets = {(k, v): set(urls) for k, v, urls in duck.sql(sql).fetchall()}
    assert {k: len(v) for k, v in sets.items()} == support
    want, kinds = [], ["domain", "file", "token"]
    while any(sets.values()):
        key = min(sets, key=lambda k: (-len(sets[k]), kinds.index(k[0]), k[1]))
        want.append((len(want) + 1, *key, len(sets[key])))
        done = set(sets[key])
        sets = {k: v - done for k, v in sets.items()}
    assert sorted(map(tuple, catalog.QUERIES["w15b_fewest_rules"](spark, sf_dir).collect())) == want and want


def test_fuzzy_pairs(spark, sf_dir):
    """Pairs of the fuzzy queries against a greedy search over whole distance tables."""
    from reference import fuzzy

    from leanarchive.operators import matching
    from leanarchive.sources import corpus

    asked, crawled = (sorted((r["page"], r["pos"], r["url"]) for r in df.select("page", "pos", "url").collect()) for df in corpus.page_url_pairs(spark, sf_dir))
    want = {(p, q): c for p in {a[0] for a in asked} for q, c in fuzzy([(i, u) for g, i, u in asked if g == p], [(i, u) for g, i, u in crawled if g == p])}
    assert {(r["page"], r["req_pos"]): r["crawl_pos"] for r in catalog.QUERIES["w12b_fuzzy_pairs"](spark, sf_dir).collect()} == want
    near = catalog.QUERIES["w12c_fuzzy_exact_first"](spark, sf_dir).collect()
    exact = {(p, i) for p, i, u in asked if u in {x[2] for x in crawled if x[0] == p}}
    assert all(r["req_url"] == r["crawl_url"] for r in near if (r["page"], r["req_pos"]) in exact) and all(r["distance"] <= 12 for r in near if r["crawl_pos"] is not None)
    assert matching.exhaustive_cost([2, 3]) == 6


def test_reported_behaviour(spark, sf_dir):
    """Which design wins, as reported: storage, failures under pinning and stripping, interactions, index I/O."""
    total = {r["config"]: r["bytes"] for r in catalog.QUERIES["w63_pipeline_configs"](spark, sf_dir).collect()}
    assert total["registered_only"] < total["lean"] < total["filter_only"] < total["incumbent"] == total["lean_off"]
    failed = {(r["client"], r["matcher"]): (r["p50"], r["p95"]) for r in catalog.QUERIES["w30_failed_fetch_fraction"](spark, sf_dir).collect()}
    assert failed[("pinned", "querystrip")] == (0.0, 0.0) < failed[("unpinned", "exact")]
    matched = {(r["client"], r["matcher"]): r["matched"] for r in catalog.QUERIES["w62_env_matrix"](spark, sf_dir).collect()}
    for client in ("pinned", "unpinned"):
        assert matched[(client, "exact")] <= matched[(client, "querystrip")] <= matched[(client, "fuzzy")]
    kept = {}
    for r in catalog.QUERIES["w33_interactions_by_config"](spark, sf_dir).collect():
        a, b = kept.get(r["config"], (0, 0))
        kept[r["config"]] = (a + r["preserved"], b + r["interactions"])
    share = {k: a / b for k, (a, b) in kept.items()}
    assert share["incumbent"] == share["filter_only"] == share["lean"] == 1 > share["no_third_party"] > share["registered_only"]
    pairs = {(r["variant"], r["handlers"]): r["with_branch_pair"] for r in catalog.QUERIES["w20b_dependency_incidence"](spark, sf_dir).collect()}
    assert pairs[("server_only", "archived")] == 0 < pairs[("server_only", "live")]
