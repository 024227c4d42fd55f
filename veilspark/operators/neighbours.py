"""The k-1 nearest other vectors of each one that needs them, ties to the smaller id."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

from .encode import base, signatures, weight

#: Signatures for which all pairs may be formed (the brute-force strategy is for tests and small tables).
MOST_FOR_PAIRS = 5_000
#: Lattice nodes times signatures up to which one pass is made; beyond, cheap nodes go first and those served drop out.
ONE_PASS_ROWS = 5_000_000
#: Lattice nodes that a plan holds; a small table with more is compared pair by pair, a large one is refused.
MOST_NODES = 20_000


def cheap_nodes(spec: QuasiSpec, limit: int, most: int | None = None) -> list[tuple[int, tuple[int, ...]]]:
    """(scaled cost, levels) of the nodes that cost less than `limit`, cheapest first; ValueError where they are more than `most`."""
    most = MOST_NODES if most is None else most
    found: list[tuple[int, tuple[int, ...]]] = [(0, ())]
    for h, step in zip(spec.quasi, spec.steps, strict=True):
        found = [(cost + v * step, (*levels, v)) for cost, levels in found for v in range(h.height + 1) if cost + v * step < limit]
        if len(found) > most:
            raise ValueError(f"more than {most} lattice nodes: use strategy='sampling'")
    return sorted(found)


def at_nodes(rows: DataFrame, nodes: list[tuple[int, tuple[int, ...]]], first: int = 0) -> DataFrame:
    """`rows` (with q) once for each node: adds node, w (its cost), levels and key (the labels at its levels).

    The nodes are a table of `MOST_NODES` rows at most, which is broadcast; so the plan doesn't grow with the lattice.
    """
    table = rows.sparkSession.createDataFrame([(first + i, cost, list(levels)) for i, (cost, levels) in enumerate(nodes)], "node int, w long, levels array<int>")
    return rows.crossJoin(F.broadcast(table)).withColumn("key", F.zip_with("q", "levels", lambda c, v: F.get(c, v)))


def lattice_size(spec: QuasiSpec) -> int:
    return prod(h.height + 1 for h in spec.quasi)


def _ranked(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("src").orderBy("w", "dst")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k - 1)


def class_weights(rows: DataFrame, spec: QuasiSpec) -> DataFrame:
    """src, dst, w: the weights of all pairs of vectors, named by their smallest row ids, src < dst; then each row once, as dst of its
    own vector, w = 0. Different vectors weigh more than 0, so the two kinds don't mix; rows x and y weigh what their vectors do.

    The vectors are few bytes for many pairs, so their file has few parts: they are dealt to all tasks, and each label is a column of
    its own, whose comparison Spark compiles, as it does not for `weight` over arrays.
    """
    rows = kept(rows.select("rid", "q"), "rows")
    sigs = kept(signatures(rows), "sigs")
    steps = {f"x{j}_{v}": (j, v, step) for j, (h, step) in enumerate(zip(spec.quasi, spec.steps, strict=True)) for v in range(h.height)}
    flat = sigs.select("sig", *[F.get(F.get("q", F.lit(j)), F.lit(v)).alias(x) for x, (j, v, _) in steps.items()])
    a, b = flat.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))).alias("a"), F.broadcast(flat).alias("b")  # one row a vector
    w = sum((F.when(F.col(f"a.{x}") != F.col(f"b.{x}"), step).otherwise(0) for x, (_, _, step) in steps.items()), F.lit(0).cast("long"))
    pairs = a.join(b, F.col("a.sig") < F.col("b.sig")).select(F.col("a.sig").alias("src"), F.col("b.sig").alias("dst"), w.alias("w"))
    own = rows.select("rid", base().alias("b")).join(sigs.select("sig", base().alias("b")), "b")
    return pairs.unionByName(own.select(F.col("sig").alias("src"), F.col("rid").alias("dst"), F.lit(0).cast("long").alias("w")))


def by_pairs(sigs: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    if sigs.count() > MOST_FOR_PAIRS:
        raise ValueError("all pairs are for small tables: use the lattice")
    a, b = sigs.where(F.col("c") < k).alias("a"), sigs.alias("b")
    pairs = a.join(b, F.col("a.sig") != F.col("b.sig"))
    return _ranked(pairs.select(F.col("a.sig").alias("src"), F.col("b.sig").alias("dst"), weight(F.col("a.q"), F.col("b.q"), spec.steps).alias("w")), k)


def by_lattice(sigs: DataFrame, spec: QuasiSpec, k: int, waves: int | None = None) -> DataFrame:
    """Two vectors meet at the lattice node of their levels, whose cost is their weight; a bucket there offers its k smallest ids.

    k ids suffice: one may be the asking vector itself and k-2 may be known already. A bucket therefore emits at most k rows
    for each vector in it, whatever its size. The top node, where all vectors meet, is no bucket: its ids are a literal.
    """
    top = sum(step * h.height for h, step in zip(spec.quasi, spec.steps, strict=True))
    nodes = cheap_nodes(spec, top)
    everywhere = [r.sig for r in sigs.select("sig").orderBy("sig").limit(k).collect()]
    at_top = lambda df: df.select(F.col("sig").alias("src"), F.lit(top).cast("long").alias("w"), F.explode(F.array(*[F.lit(i) for i in everywhere]).cast("array<bigint>")).alias("dst")).where("src <> dst")
    if waves is None:
        waves = 1 if sigs.count() * len(nodes) <= ONE_PASS_ROWS else 4
    size = -(-len(nodes) // waves)
    asking, found = sigs.where(F.col("c") < k), None
    for at in range(0, len(nodes), size):
        part = nodes[at : at + size]
        spread = lambda df: at_nodes(df.select("sig", "q"), part, at).drop("q", "levels")  # noqa: B023,E731
        first = Window.partitionBy("node", "key").orderBy("sig")
        offered = spread(sigs).withColumn("r", F.row_number().over(first)).where(F.col("r") <= k).groupBy("node", "key").agg(F.collect_list("sig").alias("ids"))
        met = spread(asking).join(offered, ["node", "key"]).select(F.col("sig").alias("src"), "w", F.explode("ids").alias("dst")).where("src <> dst")
        met = met.groupBy("src", "dst").agg(F.min("w").alias("w"))
        found = met if found is None else found.unionByName(met).groupBy("src", "dst").agg(F.min("w").alias("w"))
        if at + size >= len(nodes):
            found = found.unionByName(at_top(asking)).groupBy("src", "dst").agg(F.min("w").alias("w"))
        else:
            found = kept(_ranked(found, k).drop("rank"), "neighbours")
            sure = found.where(F.col("w") <= nodes[at + size][0]).groupBy("src").count().where(F.col("count") >= k - 1)
            asking = kept(asking.join(sure.select(F.col("src").alias("sig")), "sig", "left_anti"), "asking")
            if asking.isEmpty():
                break
    return _ranked(found, k)


def by_sampling(sigs: DataFrame, spec: QuasiSpec, k: int, tables: int = 12, seed: int = 17) -> DataFrame:
    """Near vectors, not surely the nearest: rows meet where a random half of the attributes is equal, in one of `tables` draws.

    Each bucket offers its k smallest ids, and so does the whole table, so that every vector has some neighbour. No bound or
    ratio follows from these lists; `recall` measures them against exact ones.
    """
    from random import Random

    r, m = Random(seed), len(spec.quasi)
    draws = [sorted(r.sample(range(m), (m + 1) // 2)) for _ in range(tables)]
    keys = F.array(*[F.struct(F.lit(t).alias("t"), F.array(*[F.col("q")[j][0] for j in draw]).cast("array<string>").alias("key")) for t, draw in enumerate(draws)])
    spread = sigs.select("sig", "c", "q", F.explode(keys).alias("p")).select("sig", "c", "q", "p.t", "p.key")
    first = Window.partitionBy("t", "key").orderBy("sig")
    offered = spread.withColumn("r", F.row_number().over(first)).where(F.col("r") <= k).select("t", "key", F.col("sig").alias("dst"), F.col("q").alias("qd"))
    first_ids = [(x.sig, x.q) for x in sigs.select("sig", "q").orderBy("sig").limit(k).collect()]
    every = sigs.sparkSession.createDataFrame([(i, q) for i, q in first_ids], "dst long, qd array<array<string>>")
    met = spread.where(F.col("c") < k).join(offered, ["t", "key"]).select("sig", "q", "dst", "qd")
    met = met.unionByName(sigs.where(F.col("c") < k).select("sig", "q").crossJoin(F.broadcast(every))).where("sig <> dst")  # k rows
    return _ranked(met.select(F.col("sig").alias("src"), "dst", weight(F.col("q"), F.col("qd"), spec.steps).alias("w")).distinct(), k)


def recall(found: DataFrame, exact: DataFrame) -> DataFrame:
    """recall: of all places in the exact lists, the share for which `found` has a neighbour no farther away."""
    both = exact.select("src", "rank", "w").join(found.select("src", "rank", F.col("w").alias("w_found")), ["src", "rank"], "left")
    return both.agg(F.round(F.avg((F.coalesce(F.col("w_found") <= F.col("w"), F.lit(False))).cast("double")), 6).alias("recall"))


def nearest(sigs: DataFrame, spec: QuasiSpec, k: int, strategy: str = "lattice") -> DataFrame:
    """src, dst, w (scaled), rank for signatures (sig, c, q) with fewer than k rows; all signatures answer."""
    if strategy == "pairs":
        return by_pairs(sigs, spec, k)
    if strategy == "lattice":
        nodes = lattice_size(spec)
        if nodes > MOST_NODES or (nodes > 64 and sigs.count() <= min(nodes, MOST_FOR_PAIRS)):
            return by_pairs(sigs, spec, k)  # less work there; refuses a large table
        return by_lattice(sigs, spec, k)
    if strategy == "sampling":
        return by_sampling(sigs, spec, k)
    raise ValueError(f"unknown strategy {strategy}")


def hamming_bands(rows: DataFrame, bits: int, radius: int, id_column: str = "id", word: str = "w") -> DataFrame:
    """a, b, d: all pairs of packed binary vectors within `radius`. Exact: one of radius + 1 disjoint bands must be equal."""
    bands = radius + 1
    edges = [bits * i // bands for i in range(bands + 1)]
    parts = F.array(*[F.struct(F.lit(i).alias("band"), F.shiftrightunsigned(F.shiftleft(F.col(word), 64 - hi), 64 - (hi - lo)).alias("key")) for i, (lo, hi) in enumerate(zip(edges, edges[1:], strict=False)) if hi > lo])
    keyed = rows.select(F.col(id_column).alias("id"), F.col(word).alias("w"), F.explode(parts).alias("p")).select("id", "w", "p.band", "p.key")
    a, b = keyed.alias("a"), keyed.alias("b")
    d = F.bit_count(F.col("a.w").bitwiseXOR(F.col("b.w")))
    pairs = a.join(b, (F.col("a.band") == F.col("b.band")) & (F.col("a.key") == F.col("b.key")) & (F.col("a.id") < F.col("b.id")))
    return pairs.select(F.col("a.id").alias("a"), F.col("b.id").alias("b"), d.cast("int").alias("d")).where(F.col("d") <= radius).distinct()


def neighbour_bound(sigs: DataFrame, near: DataFrame, k: int) -> DataFrame:
    """lower_bound: over all rows, the scaled distance to the (k-1)-th nearest other row. No release costs less."""
    counted = near.join(sigs.select(F.col("sig").alias("dst"), F.col("c").alias("n")), "dst")
    own = sigs.select(F.col("sig").alias("src"), F.col("c").alias("own"))
    run = Window.partitionBy("src").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    reached = counted.join(own, "src").withColumn("total", F.col("own") + F.sum("n").over(run)).where(F.col("total") >= k)
    each = reached.groupBy("src").agg(F.min("w").alias("w"), F.first("own").alias("own"))
    return each.agg(F.coalesce(F.sum(F.col("w") * F.col("own")), F.lit(0)).cast("long").alias("lower_bound"))
