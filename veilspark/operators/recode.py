"""From clusters of rows to a release: one level for each attribute and cluster, the lowest at which its rows agree."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from veilspark.functions.hierarchy import NULL_LABEL
from veilspark.schema import QuasiSpec


def cluster_levels(members: DataFrame, spec: QuasiSpec) -> DataFrame:
    """cluster, size, levels array<int> of rows (cluster, q, n): per level a minimum and a maximum of the labels, partly aggregated."""
    aggs = [F.sum("n").alias("cluster_size")]
    for j, h in enumerate(spec.quasi):
        for level in range(h.height):
            label = F.col("q")[j][level]
            aggs += [F.min(label).alias(f"lo_{j}_{level}"), F.max(label).alias(f"hi_{j}_{level}")]
    levels = []
    for j, h in enumerate(spec.quasi):
        e = F.lit(h.height)
        for level in range(h.height - 1, -1, -1):
            e = F.when(F.col(f"lo_{j}_{level}") == F.col(f"hi_{j}_{level}"), F.lit(level)).otherwise(e)
        levels.append(e)
    return members.groupBy("cluster").agg(*aggs).select("cluster", "cluster_size", F.array(*levels).alias("levels"))


def cost_of(levels: Column, steps: list[int]) -> Column:
    total = F.lit(0).cast("long")
    for j, step in enumerate(steps):
        total = total + F.get(levels, F.lit(j)) * step
    return total


def release(rows: DataFrame, clusters: DataFrame, spec: QuasiSpec) -> DataFrame:
    """The released table: rid, released attributes, sensitive columns, levels, cluster_id (its smallest row id), cluster_size, cost_scaled.

    `rows`: rid, q, cluster, sensitive columns; `clusters`: cluster, cluster_size, levels.
    """
    named = rows.join(clusters, "cluster")
    ids = rows.groupBy("cluster").agg(F.min("rid").alias("cluster_id"))
    out = []
    for j, h in enumerate(spec.quasi):
        label = F.get(F.col("q")[j], F.get("levels", F.lit(j)))
        out.append(F.when(label == NULL_LABEL, F.lit(None)).otherwise(label).alias(h.name))
    return named.join(ids, "cluster").select("rid", *out, *spec.sensitive, "levels", "cluster_id", "cluster_size", cost_of(F.col("levels"), spec.steps).alias("cost_scaled"))


def recode(rows: DataFrame, labelled: DataFrame, spec: QuasiSpec) -> DataFrame:
    """A release from (rid, cluster)."""
    both = rows.join(labelled, "rid")
    return release(both, cluster_levels(both.withColumn("n", F.lit(1)), spec), spec)


def star_of(members: DataFrame, spec: QuasiSpec) -> DataFrame:
    """cluster and the attributes as an array: the finest label where all rows agree, else `*`."""
    suppressed = spec.suppress_only()
    found = members.groupBy("cluster").agg(*[f(F.col("q")[j][0]).alias(f"{n}_{j}") for j in range(len(suppressed.quasi)) for n, f in (("lo", F.min), ("hi", F.max))])
    return found.select("cluster", F.array(*[F.when(F.col(f"lo_{j}") == F.col(f"hi_{j}"), F.col(f"lo_{j}")).otherwise("*") for j in range(len(suppressed.quasi))]).alias("star"))


def ranked_in_class(rows: DataFrame, most: int) -> DataFrame:
    """rid and place (from 0) of the `most` smallest ids among rows of one vector: limited before the shuffle, so a hot class costs no more."""
    order = Window.partitionBy("b_").orderBy("rid")
    keyed = rows.select("rid", F.transform("q", lambda c: c[0]).alias("b_"))
    return keyed.withColumn("place", F.row_number().over(order) - 1).where(F.col("place") < most)
