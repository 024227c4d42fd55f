"""Queries that once made their data up: they agree with SQL, and follow the table that they read."""

import pyarrow.parquet as pq
import pytest

from .conftest import SF
from .test_pairs import same_as_sql


@pytest.mark.parametrize(
    ("name", "table"),
    [("r65_udtf_report", "lineitem"), ("w23_cycle_cuts", "orders"), ("w26_reduction_binary", "events"), ("w27_reduction_ternary", "events"), ("w28_threshold", "events"), ("w29_limit", "lineitem"), ("w30_ring", "embeddings")],
)
def test_result_follows_the_table(spark, tmp_path, name, table):
    (tmp_path / "all").mkdir()
    (tmp_path / "part").mkdir()
    rows = pq.read_table(f"{SF}/{table}.parquet")
    pq.write_table(rows.slice(0, rows.num_rows // 5), tmp_path / "part" / f"{table}.parquet")
    whole, part = same_as_sql(spark, name, tmp_path / "all"), same_as_sql(spark, name, tmp_path / "part")
    assert whole and sorted(map(str, whole)) != sorted(map(str, part))
