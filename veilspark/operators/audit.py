"""Measures of tables and releases: anonymity, cost, bounds, uniqueness, diversity."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from veilspark.schema import QuasiSpec


def classes(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """The classes of rows equal on `columns`, with their sizes (veil_n); NULL equals NULL."""
    return df.groupBy(*columns).agg(F.count("*").alias("veil_n"))


def check_k(df: DataFrame, columns: Sequence[str], k: int) -> DataFrame:
    """One row: is_k_anonymous, min_class, violating_rows. An empty table satisfies every k."""
    sizes = classes(df, columns)
    return sizes.agg(
        (F.coalesce(F.min("veil_n"), F.lit(k)) >= k).alias("is_k_anonymous"), F.coalesce(F.min("veil_n"), F.lit(0)).cast("long").alias("min_class"), F.coalesce(F.sum(F.when(F.col("veil_n") < k, F.col("veil_n"))), F.lit(0)).cast("long").alias("violating_rows")
    )


def class_histogram(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    return classes(df, columns).groupBy(F.col("veil_n").alias("size")).agg(F.count("*").alias("classes"))


def uniqueness(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """rows, unique_rows and signatures: how many rows their combination of `columns` singles out."""
    return classes(df, columns).agg(F.sum("veil_n").cast("long").alias("n_rows"), F.coalesce(F.sum(F.when(F.col("veil_n") == 1, 1)), F.lit(0)).cast("long").alias("unique_rows"), F.count("*").alias("signatures"))


def suppression_cost(released: DataFrame, columns: Sequence[str]) -> DataFrame:
    hidden = sum((F.coalesce(F.col(c) == "*", F.lit(False)).cast("long") for c in columns), F.lit(0).cast("long"))
    return released.agg(F.coalesce(F.sum(hidden), F.lit(0)).cast("long").alias("hidden_entries"))


def generalization_cost(released: DataFrame) -> DataFrame:
    return released.agg(F.coalesce(F.sum("cost_scaled"), F.lit(0)).cast("long").alias("cost_scaled"))


def cluster_costs(released: DataFrame) -> DataFrame:
    """cluster_id, cluster_size and cost (rows times the charge of each)."""
    return released.groupBy("cluster_id").agg(F.count("*").alias("size"), F.sum("cost_scaled").cast("long").alias("cost_scaled"))


def tree_weights(edges: DataFrame, verts: DataFrame) -> DataFrame:
    """comp, vertices, weight of each tree."""
    w = edges.join(verts.withColumnRenamed("sig", "src"), "src").groupBy("comp").agg(F.sum("w").alias("weight"))
    return verts.groupBy("comp").agg(F.count("*").alias("vertices")).join(w, "comp", "left").select("comp", "vertices", F.coalesce("weight", F.lit(0)).cast("long").alias("weight"))


def forest_cost_bound(edges: DataFrame, verts: DataFrame, sigs: DataFrame) -> DataFrame:
    """Rows of each tree times its weight, summed: no release along the trees costs more."""
    rows = verts.join(sigs.select("sig", "c"), "sig").groupBy("comp").agg(F.sum("c").alias("n"))
    return tree_weights(edges, verts).join(rows, "comp").agg(F.sum(F.col("n") * F.col("weight")).cast("long").alias("forest_cost_bound"))


def ratio_bound(k: int, method: str, alphabet: int, suppress_only: bool = True, exact: bool = True) -> float | None:
    """The promised ratio to the optimum, or None where a method promises none under these conditions."""
    if method == "forest":
        return float(max(2 * k - 1, 3 * k - 5))
    if not exact or not suppress_only:
        return None
    if method == "factor12" and k == 2:
        return 1.5 if alphabet <= 2 else 2.0
    if method == "factor2" and k == 3 and alphabet <= 2:
        return 2.0
    return None


def factor_bound(k: int, weight: int, alphabet: int, suppress_only: bool = True, exact: bool = True) -> float | None:
    """What every release costs at least, by the weight of the cheapest subgraph: None where nothing follows."""
    if not exact or not suppress_only:
        return None
    if k == 2:
        return 2.0 * weight if alphabet <= 2 else 1.5 * weight
    return 1.5 * weight if k == 3 and alphabet <= 2 else None


def cyclic_cut_uses(length: int) -> dict[str, int]:
    """How often an edge of a cycle is charged over all its rotations, by the cut its length asks for: (charge, rotations)."""
    x, rest = divmod(length, 3)
    if length <= 5:
        return {"charge": length * (length - 1), "rotations": length}
    if rest == 0:
        return {"charge": 6, "rotations": 3}
    return {"charge": 6 * (x - 1) + 12, "rotations": length} if rest == 1 else {"charge": 6 * (x - 2) + 24, "rotations": length}


def diversity(df: DataFrame, columns: Sequence[str], sensitive: str, r: int) -> DataFrame:
    """Each class with its distinct sensitive values, its entropy in bits (rounded), and whether there are `r` of them."""
    each = df.groupBy(*columns, sensitive).agg(F.count("*").alias("n_"))
    total = F.sum("n_").over(Window.partitionBy(*columns))
    shares = each.withColumn("t_", total)
    p = F.col("n_") / F.col("t_")
    return shares.groupBy(*columns).agg(F.sum("n_").alias("size"), F.count_distinct(sensitive).alias("distinct_values"), F.round(-F.sum(p * F.log2(p)), 6).alias("entropy_bits")).withColumn("diverse", F.col("distinct_values") >= r)


def homogeneous_rows(df: DataFrame, columns: Sequence[str], sensitive: str) -> DataFrame:
    """homogeneous_rows: rows of classes with one sensitive value, which k-anonymity doesn't protect."""
    each = df.groupBy(*columns).agg(F.count("*").alias("size"), F.count_distinct(sensitive).alias("d"))
    return each.agg(F.coalesce(F.sum(F.when(F.col("d") <= 1, F.col("size"))), F.lit(0)).cast("long").alias("homogeneous_rows"))


def information_loss(released: DataFrame, spec: QuasiSpec) -> DataFrame:
    """attribute, mean_level, hidden_share of each attribute."""
    parts = F.array(*[F.struct(F.lit(h.name).alias("attribute"), F.get("levels", F.lit(j)).alias("level"), F.lit(h.height).alias("top")) for j, h in enumerate(spec.quasi)])
    rows = released.select(F.explode(parts).alias("p")).select("p.*")
    return rows.groupBy("attribute").agg(F.round(F.avg("level"), 6).alias("mean_level"), F.round(F.avg((F.col("level") == F.col("top")).cast("double")), 6).alias("hidden_share"))


def certified_ratio(report: DataFrame) -> DataFrame:
    """certified_ratio: cost over the lower bound of a report; null where the bound is 0. The true ratio is no larger."""
    return report.select(F.round(F.col("cost_scaled") / F.nullif(F.col("lower_bound_scaled"), F.lit(0)), 6).alias("certified_ratio"))


def cycle_span(vectors: Sequence[Sequence[object]], cycle: Sequence[int]) -> tuple[int, int]:
    """(places at which the cycle's vectors differ, the cycle's length in changes); binary: the first is half the second at most."""
    rows = [vectors[i] for i in cycle]
    length = sum(x != y for a, b in zip(rows, rows[1:] + rows[:1], strict=True) for x, y in zip(a, b, strict=True))
    return sum(len(set(c)) > 1 for c in zip(*rows, strict=True)), length
