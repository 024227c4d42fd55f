"""What the driver asks for: names, schema of the flagship, a sample of queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry

from .conftest import SF

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["w01_intro_release", "w03_uniqueness", "w05_check_k", "w06_pair_weights", "w09_knn", "w10_lower_bound", "w11_forest_k2", "w24_exact", "w28_threshold", "w29_limit", "w30_ring", "w31_triples", "w43_two_releases", "r18_rollup_hierarchy", "r34_range_frame", "r60_variant", "s01_tumbling", "s03_session"]


def test_entry(spark):
    t = entry.entry(spark)
    assert t.count() == 150 and "cluster_id" in t.columns


def test_sql_has_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", SAMPLE)
def test_query_agrees_with_its_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    con.execute("set timezone = 'UTC'")
    got = entry.queries()[name](spark, SF)
    cols = sorted(got.columns)
    want = con.execute(f"select {', '.join(cols)} from ({entry.oracle_sql()[name]})").fetchall()
    plain = lambda rows: sorted(tuple(str(x) for x in r) for r in rows)
    assert plain(got.select(*cols).collect()) == plain(want)
