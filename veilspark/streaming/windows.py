"""Releases of event streams: only closed windows, only classes that reached k."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veilspark.sources.tables import scratch


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events", time_column: str = "ts") -> DataFrame:
    """The table as a stream of its files, with the event time as a UTC timestamp (watermarks need one with a zone)."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(_folder_of(spark, sf_dir, name))
    return source.withColumn(time_column, F.col(time_column).cast("timestamp"))


def _folder_of(spark: SparkSession, sf_dir: str, name: str) -> str:
    """A stream reads folders: a table of one file is copied into one, in the shared folder."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    if at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory():
        return f"{sf_dir}/{name}.parquet"
    folder = f"{scratch(spark)}/stream-{name}-{uuid.uuid4().hex}"
    spark.read.parquet(f"{sf_dir}/{name}.parquet").write.parquet(folder)
    return folder


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what there is, into a Parquet folder, and read that."""
    spark = stream.sparkSession
    out = f"{scratch(spark)}/stream-out-{uuid.uuid4().hex}"
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", f"{out}-log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def each_batch(stream: DataFrame, work: Callable[[DataFrame], DataFrame], schema: str) -> DataFrame:
    """`work` on each micro-batch; a batch overwrites its own folder, so a repeated batch leaves one result."""
    spark = stream.sparkSession
    out = f"{scratch(spark)}/stream-batches-{uuid.uuid4().hex}"

    def write(batch: DataFrame, number: int) -> None:
        work(batch).write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{out}-log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out)


def windowed_counts(stream: DataFrame, size: str, slide: str | None, keys: list[str], lateness: str = "2 hours", k: int | None = None) -> DataFrame:
    """window_start, keys, n of closed windows; with `k`, only classes that reached it."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    counted = stream.withWatermark("ts", lateness).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"))
    out = counted.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), *keys, "n")
    return out if k is None else out.where(F.col("n") >= k)


def pooled(stream: DataFrame, key: str, k: int) -> DataFrame:
    """key, released: rows held back for a key until k are there, then released together; what never reaches k stays back."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def hold(name: tuple, frames, state: GroupState):
        waiting = state.get[0] if state.exists else 0
        n = sum(len(f) for f in frames)
        total = waiting + n
        free = total if total >= k or waiting < 0 else 0
        if waiting < 0:
            free, total = n, -1
        elif free:
            total = -1
        state.update((total,))
        if free:
            yield pd.DataFrame({"key": [name[0]], "released": [free]})

    return stream.select(F.col(key).alias("key")).groupBy("key").applyInPandasWithState(hold, "key string, released long", "waiting long", "append", GroupStateTimeout.NoTimeout)


