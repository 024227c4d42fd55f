"""The forest of the general algorithm: components of at least k rows, each edge to one of its source's nearest.

Rounds: every component with fewer than k rows proposes an edge from its sink (its one vertex without an outgoing edge) to
the first of the sink's nearest that lies elsewhere. Proposals between components form cycles at most; on each, the component
with the smallest id withdraws. Small components at least double, so about log2(k) rounds are enough.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from veilspark.sources.tables import kept

#: Signatures up to which the rounds run in the driver's memory; beyond, as joins. Both give the same forest.
LOCAL_VERTICES = 200_000


def grow(counts: dict[int, int], near: dict[int, list[tuple[int, int]]], k: int) -> tuple[dict[int, tuple[int, int]], dict[int, int], int]:
    """The rounds in memory: out edge (dst, w) of each vertex that has one, component of each vertex, and number of rounds."""
    comp = {v: v for v in counts}
    members = {v: [v] for v in counts}
    size = dict(counts)
    sink = {v: v for v in counts}
    out: dict[int, tuple[int, int]] = {}
    rounds = 0
    while True:
        asks = {}
        for c in sorted(size):
            if size[c] < k:
                pick = next(((d, w) for w, d in near.get(sink[c], ()) if comp[d] != c), None)
                if pick is not None:
                    asks[c] = pick
        if not asks:
            return out, comp, rounds
        rounds += 1
        state: dict[int, int] = {}
        for start in sorted(asks):
            path, at = [], start
            while at in asks and at not in state:
                state[at] = start
                path.append(at)
                at = comp[asks[at][0]]
            if at in asks and state.get(at) == start and at in path:
                asks.pop(min(path[path.index(at) :]))
        root: dict[int, int] = {}

        def find(c: int) -> int:
            trail = []
            while c in asks and c not in root:
                trail.append(c)
                c = comp[asks[c][0]]  # noqa: B023
            c = root.get(c, c)
            root.update(dict.fromkeys(trail, c))
            return c

        ends = {c: find(c) for c in asks}
        for c, (d, w) in asks.items():
            out[sink[c]] = (d, w)
        groups: dict[int, list[int]] = {}
        for c, r in ends.items():
            groups.setdefault(r, []).append(c)
        for r, merged in groups.items():
            every = [r, *merged]
            name, keeps = min(every), sink[r]
            total, verts = sum(size[c] for c in every), [v for c in every for v in members[c]]
            for c in every:
                del size[c], sink[c], members[c]
            size[name], sink[name], members[name] = total, keeps, verts
            for v in verts:
                comp[v] = name


def build_forest(sigs: DataFrame, near: DataFrame, k: int, local_vertices: int = LOCAL_VERTICES) -> tuple[DataFrame, DataFrame, int]:
    """(edges src, dst, w; vertices sig, comp; rounds). Chooses memory or joins by the counted number of signatures."""
    spark = sigs.sparkSession
    if sigs.count() <= local_vertices:
        counts = {r.sig: r.c for r in sigs.select("sig", "c").collect()}
        lists: dict[int, list[tuple[int, int]]] = {}
        for r in near.select("src", "rank", "w", "dst").collect():
            lists.setdefault(r.src, []).append((r.rank, r.w, r.dst))
        out, comp, rounds = grow(counts, {s: [(w, d) for _, w, d in sorted(x)] for s, x in lists.items()}, k)
        edges = spark.createDataFrame([(s, d, w) for s, (d, w) in sorted(out.items())], "src long, dst long, w long")
        return edges, spark.createDataFrame(sorted(comp.items()), "sig long, comp long"), rounds
    return _by_joins(sigs, near, k)


def _by_joins(sigs: DataFrame, near: DataFrame, k: int) -> tuple[DataFrame, DataFrame, int]:
    near = kept(near, "near")
    verts = kept(sigs.select("sig", "c", F.col("sig").alias("comp"), F.lit(True).alias("free")), "verts")
    edges, rounds = None, 0
    while True:
        size = verts.groupBy("comp").agg(F.sum("c").alias("n"), F.max(F.when(F.col("free"), F.col("sig"))).alias("sink"))
        small = size.where(F.col("n") < k)
        target = verts.select(F.col("sig").alias("dst"), F.col("comp").alias("to"))
        offers = small.join(near, F.col("sink") == F.col("src")).join(target, "dst").where("to <> comp")
        first = Window.partitionBy("comp").orderBy("rank")
        asks = kept(offers.withColumn("r", F.row_number().over(first)).where("r = 1").select("comp", "to", "src", "dst", "w"), "asks")
        n = asks.count()
        if not n:
            break
        rounds += 1
        jump = kept(asks.select("comp", F.col("to").alias("at"), F.least("comp", "to").alias("low")), "jump")
        for _ in range(max(1, (n - 1).bit_length() + 1)):
            nxt = jump.select(F.col("comp").alias("at"), F.col("at").alias("at2"), F.col("low").alias("low2"))
            jump = kept(jump.join(nxt, "at", "left").select("comp", F.coalesce("at2", "at").alias("at"), F.least("low", F.coalesce("low2", "low")).alias("low")), "jump")
        rings = jump.select(F.col("at").alias("ring")).distinct()  # where long walks end: ring members, or components that don't ask
        withdrawn = jump.join(rings, F.col("comp") == F.col("ring"), "left_semi").where("comp = low").select("comp")
        asks = kept(asks.join(withdrawn, "comp", "left_anti"), "asks")
        new = asks.select("src", "dst", "w")
        edges = new if edges is None else edges.unionByName(new)
        root = kept(asks.select("comp", F.col("to").alias("at")), "root")
        for _ in range(max(1, (n - 1).bit_length() + 1)):
            nxt = root.select(F.col("comp").alias("at"), F.col("at").alias("at2"))
            root = kept(root.join(nxt, "at", "left").select("comp", F.coalesce("at2", "at").alias("at")), "root")
        names = root.groupBy("at").agg(F.least(F.min("comp"), F.first("at")).alias("name"))
        renamed = root.join(names, "at").select("comp", "name").unionByName(names.select(F.col("at").alias("comp"), "name")).distinct()
        used = asks.select(F.col("src").alias("sig"), F.lit(False).alias("still"))
        verts = kept(verts.join(renamed, "comp", "left").join(used, "sig", "left").select("sig", "c", F.coalesce("name", "comp").alias("comp"), (F.col("free") & F.coalesce("still", F.lit(True))).alias("free")), "verts")
    if edges is None:
        edges = sigs.sparkSession.createDataFrame([], "src long, dst long, w long")
    return edges, verts.select("sig", "comp"), rounds


def audit_forest(sigs: DataFrame, edges: DataFrame, verts: DataFrame, k: int) -> DataFrame:
    """One row: acyclic (edges = vertices - components), one_out (no source twice), large (rows of the smallest component >= k)."""
    sizes = sigs.join(verts, "sig").groupBy("comp").agg(F.sum("c").alias("n"))
    v = sigs.agg(F.count("*").alias("vertices"))
    e = edges.agg(F.count("*").alias("edges"), F.count_distinct("src").alias("sources"), F.coalesce(F.sum("w"), F.lit(0)).cast("long").alias("forest_weight"))
    s = sizes.agg(F.count("*").alias("components"), F.min("n").alias("least"))
    row = v.crossJoin(e).crossJoin(s)  # three one-row tables
    return row.select((F.col("edges") == F.col("vertices") - F.col("components")).alias("acyclic"), (F.col("edges") == F.col("sources")).alias("one_out"), (F.col("least") >= k).alias("large"), "components", "forest_weight")
