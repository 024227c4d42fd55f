"""Reading the given tables, and the folder for tables that a run writes for itself."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; a temporary folder where it is unset (tests)."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="veilspark-ref-"))
    return _own[0]


def kept(df: DataFrame, label: str) -> DataFrame:
    """Write and read back: lineage ends at files that survive lost executors."""
    spark = df.sparkSession
    path = f"{scratch(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
