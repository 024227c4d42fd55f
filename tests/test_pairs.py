"""Operators on pairs: classes with their members in place of all pairs of rows, and searches."""

import math
import random
from collections import Counter

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from veilspark.functions.hierarchy import Hierarchy
from veilspark.operators import baselines
from veilspark.schema import QuasiSpec

from .conftest import SF

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def same_as_sql(spark, name, folder):
    """The query's rows, which are those of its SQL; tables that the folder has not are the given ones."""
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for t in TABLES:
        at = folder / f"{t}.parquet"
        if not at.exists():
            at.symlink_to(f"{SF}/{t}.parquet")
        con.execute(f"create view {t} as select * from '{at}'")
    got = entry.queries()[name](spark, str(folder))
    cols = sorted(got.columns)
    rows = got.select(*cols).collect()
    plain = lambda x: sorted(tuple(map(str, r)) for r in x)
    assert plain(rows) == plain(con.execute(f"select {', '.join(cols)} from ({entry.oracle_sql()[name]})").fetchall())
    return rows


@pytest.mark.parametrize(("name", "balance"), [("w06_pair_weights", 1), ("w07_weighted_pairs", 2)])
def test_pair_weights_follow_from_classes(spark, tmp_path, name, balance):
    given = pq.read_table(f"{SF}/supplier.parquet").to_pylist()
    rows = [r | {"s_suppkey": r["s_suppkey"] + 1000 * i} for r in given for i in range(40)]
    rows += [given[0] | {"s_suppkey": 90_000 + i, "s_acctbal": None} for i in range(3)]
    pq.write_table(pa.Table.from_pylist(rows, pq.read_schema(f"{SF}/supplier.parquet")), tmp_path / "supplier.parquet")
    found = same_as_sql(spark, name, tmp_path)
    assert len(found) <= len(rows) + math.comb(len(given) + 1, 2)
    own = {r.dst: r.src for r in found if r.w == 0}
    assert set(own) == {r["s_suppkey"] for r in rows}
    w = {(r.src, r.dst): r.w for r in found if r.w}
    region = dict(duckdb.sql(f"select n_nationkey, n_regionkey from '{SF}/nation.parquet'").fetchall())
    labels = lambda r: [(1, r["s_nationkey"]), (1, region[r["s_nationkey"]])] + [(balance, None if r["s_acctbal"] is None else r["s_acctbal"] // x) for x in (1000, 5000)]
    for a in rows:
        for b in rows:
            if a["s_suppkey"] < b["s_suppkey"]:
                x, y = sorted((own[a["s_suppkey"]], own[b["s_suppkey"]]))
                assert w.get((x, y), 0) == sum(p for (p, u), (_, v) in zip(labels(a), labels(b), strict=True) if u != v)


@pytest.mark.parametrize("name", ["w06_pair_weights", "w07_weighted_pairs"])
def test_pairs_of_many_classes_are_dealt_to_many_tasks(spark, tmp_path, name):
    given = pq.read_table(f"{SF}/supplier.parquet").to_pylist()
    rows = [r | {"s_suppkey": r["s_suppkey"] + 1000 * i, "s_acctbal": r["s_acctbal"] + 10_000 * i} for r in given for i in range(30)]
    pq.write_table(pa.Table.from_pylist(rows, pq.read_schema(f"{SF}/supplier.parquet")), tmp_path / "supplier.parquet")
    found = same_as_sql(spark, name, tmp_path)
    classes = len({r.src for r in found if not r.w})
    assert classes > 200
    assert sum(r.w > 0 for r in found) == math.comb(classes, 2)
    pairs = entry.queries()[name](spark, str(tmp_path)).where("w > 0")
    tasks = [r["count"] for r in pairs.groupBy(F.spark_partition_id().alias("task")).count().collect()]
    assert sum(tasks) == math.comb(classes, 2)
    assert max(tasks) <= sum(tasks) / 3


def test_greedy_cover_of_more_rows_than_a_matrix_holds(spark):
    r = random.Random(3)
    rows = [(i, "ab"[i % 2], "x") for i in range(5200)] + [(6000 + i, str(r.randint(0, 30)), r.choice("xyz")) for i in range(150)]
    df = spark.createDataFrame(rows, "id long, x string, y string")
    t = baselines.greedy_cover(df, QuasiSpec((Hierarchy.suppress("x"), Hierarchy.suppress("y")), id_column="id"), 3).collect()
    assert sorted(x.rid for x in t) == [i for i, *_ in rows]
    by: dict = {}
    for x in t:
        by.setdefault(x.cluster_id, []).append(x)
    values = {i: (x, y) for i, x, y in rows}
    n = Counter(values.values())
    for part in by.values():
        assert len(part) >= 3 and {p.cluster_size for p in part} == {len(part)}
        for p in part:
            need = [len({values[q.rid][j] for q in part}) > 1 for j in range(2)]
            assert list(p.levels) == need and p.cost_scaled == sum(need)
    assert all(len({values[q.rid] for q in p}) == 1 or any(n[values[q.rid]] < 3 for q in p) for p in by.values())


def test_hamming_search_meets_every_row(spark, tmp_path):
    given = pq.read_table(f"{SF}/embeddings.parquet").to_pylist()[:101]
    given[50]["embedding"] = [None, *given[50]["embedding"][1:]]
    given[7]["embedding"] = None
    pq.write_table(pa.Table.from_pylist(given, pq.read_schema(f"{SF}/embeddings.parquet")), tmp_path / "embeddings.parquet")
    found = same_as_sql(spark, "w08_hamming", tmp_path)
    ids = [r["vec_id"] for r in given]
    assert sorted((r.a, r.b) for r in found) == sorted((a, b) for a in ids for b in ids if a % 50 == 0 and a != b)
