"""Rows as vectors of label chains, and their collapse to signatures with counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veilspark.schema import QuasiSpec


def encode(df: DataFrame, spec: QuasiSpec) -> DataFrame:
    """rid, q (array of label chains, in attribute order) and the sensitive columns.

    The id column is the row's id; without one, ids rise with the rows' values over ranges of them. Equal rows are
    interchangeable; write the result before it is used twice, so that its ids stay.
    """
    spec.check(df)
    chains = F.array(*[h.chain() for h in spec.quasi])
    if spec.id_column:
        rows = df.withColumn("rid", F.col(spec.id_column).cast("long"))
    else:
        ordered = df.repartitionByRange(*df.columns).sortWithinPartitions(*df.columns)
        rows = ordered.withColumn("rid", F.monotonically_increasing_id())
    return rows.select("rid", chains.alias("q"), *spec.sensitive)


def base(q: str = "q"):
    """The finest labels of a row, as one array: equal for rows at distance 0."""
    return F.transform(F.col(q), lambda c: c[0])


def signatures(rows: DataFrame) -> DataFrame:
    """sig (smallest row id), c (rows), q: one row for each distinct vector; counted with partial aggregation."""
    return rows.groupBy(base().alias("b")).agg(F.min("rid").alias("sig"), F.count("*").alias("c"), F.first("q").alias("q")).select("sig", "c", "q")


def weight(a, b, steps: list[int]):
    """Scaled edge weight: for each attribute the levels at which the chains differ, which is the first at which they meet."""
    total = F.lit(0).cast("long")
    for j, step in enumerate(steps):
        x, y = F.get(a, F.lit(j)), F.get(b, F.lit(j))
        total = total + F.aggregate(F.zip_with(x, y, lambda u, v: (u != v).cast("long")), F.lit(0).cast("long"), lambda s, d: s + d) * step
    return total
