"""Connected components by alternating star contractions, without collecting edges."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def components(edges: DataFrame, keep: Callable[[DataFrame, str], DataFrame], src: str = "src", dst: str = "dst", most_rounds: int = 60) -> DataFrame:
    """node, comp (the smallest node of its component) for every node that an edge touches.

    Large stars hang the larger neighbours of each node on its smallest neighbour, small stars the smaller ones; both keep
    components as they are, and O(log n) alternations (measured: about the log of the longest path) leave one star each.
    `keep(df, label)` must cut lineage: it writes a table to a folder that all executors share, or checkpoints. Edges with a
    null end are left out; loops keep their node as its own component.
    """
    a, b = F.col(src), F.col(dst)
    valid = edges.where(a.isNotNull() & b.isNotNull())
    nodes = valid.select(a.alias("node")).union(valid.select(b.alias("node"))).distinct()
    pairs = keep(valid.where(a != b).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "edges")
    before = None
    for _ in range(most_rounds):
        both = pairs.select(F.col("u").alias("x"), F.col("v").alias("y")).union(pairs.select(F.col("v").alias("x"), F.col("u").alias("y")))
        low = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        large = both.join(low, "x").where("y > x").select(F.col("y").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("u").alias("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
        pairs = keep(small.select("e.u", "e.v").where("u <> v").distinct(), "edges")
        now = pairs.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return nodes.join(pairs.select(F.col("u").alias("node"), F.col("v").alias("comp")), "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))
