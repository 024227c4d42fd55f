"""The release of a table, end to end: encode, collapse, find neighbours, link, pack, recode."""

from __future__ import annotations

from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veilspark.operators import audit, decompose, factors
from veilspark.operators.encode import encode, signatures
from veilspark.operators.forest import build_forest
from veilspark.operators.neighbours import nearest, neighbour_bound
from veilspark.operators.recode import cluster_levels, ranked_in_class, release
from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

#: Vertices that a packing group has about; a component is never divided.
GROUP_VERTICES = 5_000
METHODS = ("forest", "factor12", "factor2")


@dataclass
class Release:
    """A released table and what is known about how it came about."""

    table: DataFrame
    spec: QuasiSpec
    k: int
    method: str
    signatures: DataFrame
    near: DataFrame | None = None
    edges: DataFrame | None = None
    verts: DataFrame | None = None
    rounds: int = 0
    strategy: str = "lattice"
    exact: bool = True
    factor_weight: int | None = None
    steps: list[str] = field(default_factory=list)
    rows: DataFrame | None = None

    def explain(self) -> str:
        return " -> ".join(self.steps)

    def _alphabet(self) -> int:
        """The most distinct values of an attribute."""
        return max(self.signatures.select(*[F.count_distinct(F.col("q")[j][0]) for j in range(len(self.spec.quasi))]).first())

    def report(self) -> DataFrame:
        """One row: n, k, method, clusters, sizes, cost, bounds and the promised ratio (null where none is promised)."""
        t = self.table
        alphabet = self._alphabet()
        row = t.agg(F.count("*").alias("n"), F.count_distinct("cluster_id").alias("clusters"), F.min("cluster_size").alias("min_size"), F.max("cluster_size").alias("max_size"), F.coalesce(F.sum("cost_scaled"), F.lit(0)).cast("long").alias("cost_scaled"))
        row = row.withColumns({"k": F.lit(self.k), "method": F.lit(self.method), "scale": F.lit(self.spec.scale), "exact": F.lit(self.exact), "rounds": F.lit(self.rounds)})
        if self.edges is not None:
            row = row.crossJoin(self.edges.agg(F.coalesce(F.sum("w"), F.lit(0)).cast("long").alias("forest_weight_scaled")))
        if self.near is not None and self.strategy != "sampling":
            row = row.crossJoin(neighbour_bound(self.signatures, self.near, self.k).withColumnRenamed("lower_bound", "lower_bound_scaled"))
        if self.factor_weight is not None:  # the optimum weighs so much at least, where the subgraph is the optimum
            low = audit.factor_bound(self.k, self.factor_weight, alphabet, all(h.height == 1 for h in self.spec.quasi), self.exact)
            row = row.withColumns({"factor_weight_scaled": F.lit(self.factor_weight).cast("long"), "factor_bound_scaled": F.lit(low).cast("double")})
        promised = None if self.strategy == "sampling" else audit.ratio_bound(self.k, self.method, alphabet, all(h.height == 1 for h in self.spec.quasi), self.exact)
        return row.withColumn("ratio_promised", F.lit(promised).cast("double"))


def _labelled(rows: DataFrame, sigs: DataFrame, places: DataFrame, k: int) -> DataFrame:
    """rows with the cluster of each: (class, place) pairs that were packed, and for the rest of large classes a cluster of their own.

    Cluster names are strings that sort out later by smallest row id; `places`: sig, place, piece.
    """
    ranked = ranked_in_class(rows, 3 * k)
    keyed = rows.withColumn("b_", F.transform("q", lambda c: c[0]))
    named = keyed.join(sigs.select(F.transform("q", lambda c: c[0]).alias("b_"), "sig", "c"), "b_").drop("b_")
    named = named.join(ranked.select("rid", "place"), "rid", "left")
    return named.join(places, ["sig", "place"], "left").withColumn("cluster", F.coalesce("piece", F.concat(F.lit("own "), F.col("sig").cast("string")))).drop("place", "piece", "sig", "c")


def anonymize(df: DataFrame, spec: QuasiSpec, k: int, method: str = "forest", mode: str = "generalize", strategy: str = "lattice", allow_delete: bool = False, cut_objective: str = "kept") -> Release:
    """Release `df` so that every row has k-1 twins on the quasi-identifiers.

    `method`: forest (any k), factor12 (k = 2) or factor2 (k = 3). `mode`: generalize, or suppress (entries are kept or hidden).
    Fewer than k rows raise ValueError; so does k < 2. With `allow_delete`, rows whose deletion (all attributes hidden,
    no twins needed) is cheaper leave their clusters; such rows have cluster_id null and deleted = true. An empty table gives
    an empty release.
    """
    if k < 2:
        raise ValueError("k is at least 2")
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    if mode == "suppress":
        spec = spec.suppress_only()
    rows = kept(encode(df, spec), "rows")
    sigs = kept(signatures(rows), "signatures")
    n = sigs.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    if 0 < n < k:
        raise ValueError(f"{n} rows can't hide among {k}")
    steps = ["Encode", "Collapse"]
    out = Release(rows, spec, k, method, sigs, strategy=strategy, rows=rows)
    if method == "forest":
        near = kept(nearest(sigs, spec, k, strategy), "nearest")
        edges, verts, rounds = build_forest(sigs, near, k)
        edges, verts = kept(edges, "edges"), kept(verts, "verts")
        out.near, out.edges, out.verts, out.rounds = near, edges, verts, rounds
        joined = verts.join(sigs.select("sig", "c"), "sig").join(edges.withColumnRenamed("src", "sig"), "sig", "left")

        # whole components, many to a group: a group has a cost of its own
        groups = max(8, verts.count() // GROUP_VERTICES)

        def pack(pdf: pd.DataFrame) -> pd.DataFrame:
            counts: dict[int, list[tuple[int, int]]] = {}
            links: dict[int, dict[int, tuple[int, int]]] = {}
            for comp, v, c, has, d, w in zip(*(pdf[x].tolist() for x in ("comp", "sig", "c", "has", "dst", "w")), strict=True):
                counts.setdefault(comp, []).append((v, c))
                if has:
                    links.setdefault(comp, {})[v] = (d, w)
            found = [(v, i, f"{comp} {p}") for comp, part in counts.items() for v, i, p in decompose.assign(part, links.get(comp, {}), k)]
            return pd.DataFrame(found, columns=["sig", "place", "piece"])

        # no nulls go to pandas: ids with some would come as floats
        spread = joined.select("sig", "comp", "c", F.col("dst").isNotNull().alias("has"), F.coalesce("dst", F.lit(0)).alias("dst"), F.coalesce("w", F.lit(0)).alias("w"), F.pmod(F.xxhash64("comp"), F.lit(groups)).alias("group_"))
        places = spread.groupBy("group_").applyInPandas(pack, "sig long, place int, piece string")
        steps += ["Neighbours", f"Link({rounds})", "Pack"]
    else:
        near = kept(nearest(sigs, spec, k, strategy), "nearest")
        out.near = near
        places, out.exact, out.factor_weight = factors.clusters(sigs, near, spec, k, method, cut_objective)
        steps += ["Neighbours", "Blocks", "Factor"]
    labelled = kept(_labelled(rows, sigs, places, k), "labelled")
    clusters = cluster_levels(labelled.withColumn("n", F.lit(1)), spec)
    out.table = release(labelled, clusters, spec)
    steps += ["Recode", "Release"]
    if allow_delete:
        out.table = prune_outliers(labelled, spec, k)
        steps.append("Prune")
    out.steps = steps
    return out


def tighten(released: DataFrame, rows: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    """The release with clusters of 2k rows or more divided where that lowers the cost; it never costs more.

    `released`: with rid, cluster_id, cost_scaled; `rows`: rid, q and the sensitive columns. Rows of a cluster are sorted by
    their labels and cut where the two sides are cheapest, again and again. Clusters without cost are left alone.
    """
    heights, steps = [h.height for h in spec.quasi], spec.steps

    def cost(chains: list) -> int:
        return len(chains) * sum(steps[j] * next(v for v in range(h + 1) if len({c[j][v] for c in chains}) <= 1) for j, h in enumerate(heights))

    def divide(part: list) -> list[list]:
        whole = cost([q for _, q in part])
        options = [(cost([q for _, q in part[:i]]) + cost([q for _, q in part[i:]]), i) for i in range(k, len(part) - k + 1)]
        if not whole or not options or min(options)[0] >= whole:
            return [part]
        at = min(options)[1]
        return divide(part[:at]) + divide(part[at:])

    def each(pdf: pd.DataFrame) -> pd.DataFrame:
        part = sorted(zip(pdf["rid"], pdf["q"], strict=True), key=lambda x: ([list(c)[::-1] for c in x[1]], x[0]))
        name = int(pdf["cluster_id"].iloc[0])
        return pd.DataFrame([(rid, f"{name} {i}") for i, p in enumerate(divide(part)) for rid, _ in p], columns=["rid", "cluster"])

    costly = released.where("cost_scaled > 0").select("rid", "cluster_id").join(rows.select("rid", "q"), "rid")
    named = costly.groupBy("cluster_id").applyInPandas(each, "rid long, cluster string")
    named = named.unionByName(released.where("cost_scaled = 0").select("rid", F.col("cluster_id").cast("string").alias("cluster")))
    both = kept(rows.join(named, "rid"), "tightened")
    return release(both, cluster_levels(both.withColumn("n", F.lit(1)), spec), spec)


def prune_outliers(labelled: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    """The release where rows may be deleted: out of each cluster of more than k rows, as long as that lowers its cost.

    A deleted row costs as much as all its entries hidden. Clusters without cost are left alone, whatever their size, so only
    packed ones, of bounded size, are looked into.
    """
    whole = sum(s * h.height for s, h in zip(spec.steps, spec.quasi, strict=True))
    heights, unit_steps = [h.height for h in spec.quasi], spec.steps
    own = labelled.where(F.col("cluster").startswith("own ")).withColumn("deleted", F.lit(False))
    packed = labelled.where(~F.col("cluster").startswith("own "))

    def cost(chains) -> int:
        total = 0
        for j, height in enumerate(heights):
            level = next(v for v in range(height + 1) if len({c[j][v] for c in chains}) <= 1)
            total += level * unit_steps[j]
        return total * len(chains)

    def prune(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rid").reset_index(drop=True)
        chains = list(pdf["q"])
        live = list(range(len(pdf)))
        now = cost(chains)
        while len(live) > k:
            best = min((cost([chains[i] for i in live if i != x]), x) for x in live)
            if best[0] + whole >= now:
                break
            now = best[0]
            live.remove(best[1])
        return pd.DataFrame({"rid": pdf["rid"], "deleted": [i not in live for i in range(len(pdf))]})

    gone = packed.select("cluster", "rid", "q").groupBy("cluster").applyInPandas(prune, "rid long, deleted boolean")
    every = kept(own.unionByName(packed.join(gone, "rid").select(*own.columns)), "pruned")
    left = every.where(~F.col("deleted")).drop("deleted")
    table = release(left, cluster_levels(left.withColumn("n", F.lit(1)), spec), spec).withColumn("deleted", F.lit(False))
    gone_rows = every.where("deleted").select(
        "rid", *[F.lit("*").alias(h.name) for h in spec.quasi], *spec.sensitive, F.array(*[F.lit(h) for h in heights]).alias("levels"), F.lit(None).cast("long").alias("cluster_id"), F.lit(1).cast("long").alias("cluster_size"), F.lit(whole).cast("long").alias("cost_scaled"), F.lit(True).alias("deleted")
    )
    return table.unionByName(gone_rows)
