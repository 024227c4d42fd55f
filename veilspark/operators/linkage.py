"""What releases give away: linkage to a public table, diversity of sensitive values, intersections of releases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veilspark.functions.hierarchy import NULL_LABEL
from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

from .encode import encode, weight
from .recode import cluster_levels, release


def linkage_candidates(released: DataFrame, public: DataFrame, spec: QuasiSpec, id_column: str) -> DataFrame:
    """id, candidates: released rows that a public record may be. Each pattern of levels in the release is one equal-key join.

    Public rows are generalized to the patterns that occur, which are few (a level for each attribute), never compared row by row.
    """
    labels = F.array(*[F.coalesce(F.col(h.name), F.lit(NULL_LABEL)) for h in spec.quasi])
    target = released.select("levels", labels.alias("key")).groupBy("levels", "key").agg(F.count("*").alias("n"))
    patterns = [list(r.levels) for r in released.select("levels").distinct().collect()]
    rows = public.select(F.col(id_column).alias("id"), F.array(*[h.chain() for h in spec.quasi]).alias("q"))
    keys = F.array(*[F.struct(F.array(*[F.lit(v) for v in p]).alias("levels"), F.array(*[F.col("q")[j][v] for j, v in enumerate(p)]).alias("key")) for p in patterns])
    asked = rows.select("id", F.explode(keys).alias("p")).select("id", "p.levels", "p.key")
    return rows.select("id").join(asked.join(target, ["levels", "key"]).groupBy("id").agg(F.sum("n").alias("candidates")), "id", "left").select("id", F.coalesce("candidates", F.lit(0)).cast("long").alias("candidates"))


def enforce_diversity(rows: DataFrame, labelled: DataFrame, spec: QuasiSpec, sensitive: str, r: int, most_rounds: int = 20) -> DataFrame:
    """A release whose clusters have r distinct sensitive values: poor clusters join the next one in the order of their labels.

    `labelled`: rid, cluster. Each round at least halves the poor ones, or everything becomes one cluster. NULL is no value.
    """
    from pyspark.sql import Window

    both = kept(rows.join(labelled, "rid"), "diverse")
    if both.agg(F.count_distinct(sensitive)).first()[0] < r:
        raise ValueError(f"the table has fewer than {r} sensitive values")
    for _ in range(most_rounds):
        each = both.groupBy("cluster").agg(F.count_distinct(sensitive).alias("d"), F.min(F.struct(*[F.col("q")[j][0] for j in range(len(spec.quasi))], "rid")).alias("lead"))
        each = kept(each.withColumn("poor", F.col("d") < r), "clusters")
        if each.where("poor").isEmpty():
            break
        order = Window.orderBy("lead")
        # a poor cluster joins its successor unless a poor predecessor has joined it already; the last joins its predecessor
        seq = each.withColumn("i", F.row_number().over(order)).withColumn("run", F.sum(F.when(~F.lag("poor", 1, False).over(order), 1).otherwise(0)).over(order))
        seq = seq.withColumn("in_run", F.row_number().over(Window.partitionBy("run").orderBy("i")) - 1).withColumn("last", F.max("i").over(Window.partitionBy()))
        named = seq.withColumn("group", F.concat_ws("/", "run", F.floor(F.col("in_run") / 2)))
        size = named.groupBy("group").agg(F.count("*").alias("n"), F.max("poor").alias("poor_"), F.min("i").alias("at"))
        prior = named.select(F.col("i").alias("before"), F.col("group").alias("home"))
        alone = size.where("n = 1 and poor_").join(prior, F.col("before") == F.col("at") - 1).select("group", "home")
        new = named.join(alone, "group", "left").select("cluster", F.coalesce("home", "group").alias("to"))
        both = kept(both.join(new, "cluster").drop("cluster").withColumnRenamed("to", "cluster"), "diverse")
    return release(both, cluster_levels(both.withColumn("n", F.lit(1)), spec), spec)


def release_intersection_audit(first: DataFrame, second: DataFrame) -> DataFrame:
    """rid, shared_rows: rows that share its cluster in either release. A small number tells more than each release alone does."""
    a = first.select("rid", F.col("cluster_id").alias("c1"))
    b = second.select("rid", F.col("cluster_id").alias("c2"))
    joined = a.join(b, "rid")
    size = joined.groupBy("c1", "c2").agg(F.count("*").alias("shared_rows"))
    return joined.join(size, ["c1", "c2"]).select("rid", "shared_rows")


def incremental_release(previous: DataFrame, inserted: DataFrame, deleted_ids: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    """rid, cluster after a change: new rows join the cluster of the nearest member, clusters fallen under k join their nearest.

    `previous`: rid, q, cluster; `inserted`: rows in the shape of the source; `deleted_ids`: rid. Only touched clusters change.
    Distances are to one representative of each cluster, so the work is new rows times clusters of a size-checked table.
    """
    left = kept(previous.join(deleted_ids, "rid", "left_anti"), "left")
    new = encode(inserted, spec).select("rid", "q")
    heads = left.groupBy("cluster").agg(F.count("*").alias("n"), F.min_by("q", "rid").alias("head"))
    heads = kept(heads, "heads")
    if heads.count() > 20_000:
        raise ValueError("too many clusters to compare: release anew")
    whole = heads.where(F.col("n") >= k)
    loose = new.select("rid", "q").unionByName(left.join(heads.where(F.col("n") < k).select("cluster"), "cluster").select("rid", "q"))
    near = loose.join(F.broadcast(whole)).select("rid", "q", F.struct(weight(F.col("q"), F.col("head"), spec.steps).alias("w"), "cluster").alias("o")).groupBy("rid").agg(F.min("o").alias("o"), F.first("q").alias("q"))
    stays = left.join(whole.select("cluster"), "cluster").select("rid", "q", "cluster")
    return stays.unionByName(near.select("rid", "q", F.col("o.cluster").alias("cluster")))
