"""Methods that the paper's are compared with."""

from __future__ import annotations

from collections.abc import Iterator
from heapq import heapify, heappop, heappush
from itertools import combinations, product

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

from .encode import base, encode, signatures
from .factors import chain_weight
from .neighbours import nearest
from .recode import cluster_levels, recode, release

#: Rows that the matching of pairs holds in memory.
MOST_PAIR_ROWS = 14


def suppress_all(df: DataFrame, spec: QuasiSpec) -> DataFrame:
    """Every quasi-identifying entry hidden: one class."""
    return df.drop(*spec.identifiers).select(*[F.lit("*").alias(h.name) for h in spec.quasi], *spec.sensitive)


def drop_identifiers(df: DataFrame, spec: QuasiSpec) -> DataFrame:
    """Identifying columns dropped, nothing else: shown not to protect."""
    return df.drop(*spec.identifiers)


def chop(df: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    """Rows sorted by their labels, coarse levels first, and cut every k rows; the last cluster takes what is left."""
    rows = kept(encode(df, spec), "chop")
    n = rows.count()
    if 0 < n < k:
        raise ValueError(f"{n} rows can't hide among {k}")
    order = [F.col("q")[j][level] for j, h in enumerate(spec.quasi) for level in range(h.height - 1, -1, -1)]
    place = F.row_number().over(Window.orderBy(*order, "rid")) - 1
    last = max(1, n // k) - 1
    return recode(rows, rows.select("rid", F.least(F.floor(place / k), F.lit(last)).cast("string").alias("cluster")), spec)


def full_domain(df: DataFrame, spec: QuasiSpec, k: int) -> tuple[tuple[int, ...] | None, DataFrame]:
    """One level for each attribute of the whole table: the cheapest node of the lattice that is k-anonymous (ties: smaller levels).

    Nodes are tried on the signature table, cheapest first, and those below a known failure of a finer attribute set are still
    tried: the first that holds is the cheapest.
    """
    rows = kept(encode(df, spec), "full")
    sigs = kept(signatures(rows), "full-sigs")
    steps = spec.steps
    nodes = sorted((sum(v * s for v, s in zip(levels, steps, strict=True)), levels) for levels in product(*[range(h.height + 1) for h in spec.quasi]))
    picked = None
    for at in range(0, len(nodes), 24):  # a batch of nodes in one job
        part = nodes[at : at + 24]
        keys = F.array(*[F.struct(F.lit(at + i).alias("node"), F.array(*[F.col("q")[j][level] for j, level in enumerate(levels)]).alias("key")) for i, (_, levels) in enumerate(part)])
        sizes = sigs.select("c", F.explode(keys).alias("p")).groupBy("p.node", "p.key").agg(F.sum("c").alias("n"))
        good = sizes.groupBy("node").agg(F.min("n").alias("least")).where(F.col("least") >= k).agg(F.min("node")).first()[0]
        if good is not None:
            picked = nodes[good][1]
            break
    levels = picked or tuple(h.height for h in spec.quasi)
    keyed = rows.withColumn("cluster", F.to_json(F.array(*[F.col("q")[j][v] for j, v in enumerate(levels)])))
    sizes = keyed.groupBy("cluster").agg(F.count("*").alias("cluster_size")).withColumn("levels", F.array(*[F.lit(v) for v in levels]))
    return picked, release(keyed, sizes, spec)


def _small(rows: DataFrame, most: int) -> list[tuple[int, list[list[str]]]]:
    found = [(r.rid, r.q) for r in rows.select("rid", "q").orderBy("rid").limit(most + 1).collect()]
    if len(found) > most:
        raise ValueError(f"at most {most} rows")
    return found


def _cheapest_first(balls: list[list[tuple[int, int]]], costs: list[float], left: list[int]) -> list[list[tuple[int, int]]]:
    """Again and again the ball with the least price for each row that it covers first: what each ball taken covers.

    A ball is (vector, rows of it); left[v] rows of vector v are free, and get used up. Prices for a row only rise while rows get
    covered, so the cheapest ball of a heap is priced anew and stands if its price still does.
    """
    covers = lambda ball: [(v, min(n, left[v])) for v, n in ball if left[v]]
    heap = [(c / sum(n for _, n in part), x) for x, (c, b) in enumerate(zip(costs, balls, strict=True)) if (part := covers(b))]
    heapify(heap)
    free, chosen = sum(left), []
    while free:
        price, x = heappop(heap)
        part = covers(balls[x])
        size = sum(n for _, n in part)
        if part and costs[x] / size == price:
            for v, n in part:
                left[v] -= n
            free -= size
            chosen.append(part)
        elif part:
            heappush(heap, (costs[x] / size, x))
    return chosen


def cover_by_balls(w: np.ndarray, k: int) -> list[list[int]]:
    """Parts of a greedy cover of rows, by their weights: the cheapest ball for each row that it covers first.

    A ball has a row and the k-1 to 2k-2 nearest others (ties: smaller places), and costs its size times its diameter.
    """
    balls: list[list[tuple[int, int]]] = []
    costs: list[float] = []
    for i in range(len(w)):
        far = w[i].copy()
        far[i] = -1  # first in its own ball, however many rows are equal to it
        order = np.argsort(far, kind="stable")[: 2 * k - 1]
        inner = w[np.ix_(order, order)]
        for size in range(k, len(order) + 1):
            balls.append([(x, 1) for x in order[:size].tolist()])
            costs.append(int(inner[:size, :size].max()) * size + 1e-9)
    return [[x for x, _ in part] for part in _cheapest_first(balls, costs, [1] * len(w))]


class _Vectors:
    """Vectors (sig, c, q) by number, with their labels as integers: a column for each attribute and level."""

    def __init__(self, found: list, steps: tuple[int, ...]):
        self.sigs, self.count = [r.sig for r in found], [r.c for r in found]
        self.number = {s: i for i, s in enumerate(self.sigs)}
        heights = [len(c) for c in found[0].q]
        self.steps = np.repeat(np.array(steps), heights)
        self.labels = np.empty((len(found), sum(heights)), np.int32)
        for at, (j, level) in enumerate((j, level) for j, h in enumerate(heights) for level in range(h)):
            code: dict = {}
            self.labels[:, at] = [code.setdefault(r.q[j][level], len(code)) for r in found]

    def weights(self, i: int, others: list[int]) -> np.ndarray:
        return ((self.labels[others] != self.labels[i]) * self.steps).sum(1)

    def balls(self, i: int, others: list[int], k: int) -> Iterator[tuple[list[tuple[int, int]], float]]:
        """The balls of k to 2k-1 rows around a row of vector i, with their costs; `others` nearest first."""
        inside, size, far, at = [i], self.count[i], 0, iter(others)
        for most in range(k, 2 * k):
            while size < most and (x := next(at, None)) is not None:
                far = max(far, int(self.weights(x, inside).max()))
                inside.append(x)
                size += self.count[x]
            if size < most:
                return
            before = size - self.count[inside[-1]]
            yield [(v, self.count[v]) for v in inside[:-1]] + [(inside[-1], most - before)], far * most + 1e-9


def greedy_cover(df: DataFrame, spec: QuasiSpec, k: int) -> DataFrame:
    """Greedy cover by balls of k to 2k-1 rows, each priced by size times diameter; rows covered twice stay in the first ball.

    k equal rows or more are a cluster that costs nothing, so it comes first; equal rows are otherwise alike, and balls count them.
    A ball that keeps fewer than k rows gives them to the nearest full cluster. The approach of the k log k approximation. Spark
    finds the nearest vectors; the driver holds each distinct vector and, for one with fewer than k rows, 2k-2 others.
    """
    rows = kept(encode(df, spec), "cover")
    sigs = kept(signatures(rows), "cover-sigs")
    total = sigs.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    if total < k:
        raise ValueError(f"{total} rows can't hide among {k}")
    v = _Vectors(sigs.orderBy("sig").collect(), spec.steps)
    few = [i for i, c in enumerate(v.count) if c < k]
    others: dict[int, list[int]] = {i: [] for i in few}
    if few:
        near = nearest(sigs, spec, 2 * k - 1).join(sigs.where(F.col("c") < k).select(F.col("sig").alias("src")), "src")
        for r in near.select("src", "dst").orderBy("src", "rank").collect():
            others[v.number[r.src]].append(v.number[r.dst])
    found = [b for i in few for b in v.balls(i, others[i], k)]
    left = [c if c < k else 0 for c in v.count]
    chosen = _cheapest_first([b for b, _ in found], [c for _, c in found], left)
    full = [[(i, c)] for i, c in enumerate(v.count) if c >= k] + [p for p in chosen if sum(n for _, n in p) >= k]
    place = [(i, c) for c, p in enumerate(full) for i, _ in p]
    inside, cluster = [i for i, _ in place], [c for _, c in place]
    parts = [(v.sigs[i], n, c) for c, p in enumerate(full) for i, n in p]
    for i, n in (x for p in chosen if sum(n for _, n in p) < k for x in p):
        parts.append((v.sigs[i], n, cluster[int(v.weights(i, inside).argmin())]))
    parts.sort()
    taken: dict[int, int] = {}
    spans = []
    for sig, n, c in parts:
        spans.append((sig, taken.get(sig, 0), taken.get(sig, 0) + n, str(c)))
        taken[sig] = taken.get(sig, 0) + n
    named = df.sparkSession.createDataFrame(spans, "sig long, low long, high long, cluster string")
    known = rows.select("rid", base().alias("b_")).join(sigs.select("sig", "c", base().alias("b_")), "b_")
    whole = known.where(F.col("c") >= k).join(named, "sig").select("rid", "cluster")
    nth = F.row_number().over(Window.partitionBy("sig").orderBy("rid")) - 1
    split = known.where(F.col("c") < k).withColumn("nth", nth).join(named, "sig").where("nth >= low and nth < high").select("rid", "cluster")
    return recode(rows, whole.unionByName(split), spec)


def best_pairs(w: list[list[int]]) -> tuple[int, list[tuple[int, ...]]]:
    """Least weight of pairs through all rows; with an odd number, one row joins a pair as a third."""
    n = len(w)
    best: dict[int, tuple[int, tuple[int, ...]]] = {0: (0, ())}
    for mask in range(1 << n):
        if mask not in best:
            continue
        free = [i for i in range(n) if not mask >> i & 1]
        for j in free[1:]:
            groups = [(free[0], j)]
            if n % 2 and len(free) == n:
                groups += [(free[0], j, m) for m in free[1:] if m > j]
            for g in groups:
                cost = best[mask][0] + sum(sorted(w[a][b] for a, b in combinations(g, 2))[: len(g) - 1])
                to = mask | sum(1 << i for i in g)
                if to not in best or cost < best[to][0]:
                    best[to] = (cost, g)
    mask, out = (1 << n) - 1, []
    if mask not in best:  # an odd number whose third doesn't sit with the first row
        third = n - 1
        total, pairs = best_pairs([r[:third] for r in w[:third]])
        at = min(range(len(pairs)), key=lambda i: min(w[third][x] for x in pairs[i]))
        pairs[at] = (*pairs[at], third)
        return total + min(w[third][x] for x in pairs[at][:2]), pairs
    total = best[mask][0]
    while mask:
        out.append(best[mask][1])
        mask &= ~sum(1 << i for i in best[mask][1])
    return total, out


def pairs_only(df: DataFrame, spec: QuasiSpec) -> DataFrame:
    """k = 2 by pairs alone, for small tables: what degree 2 is worth."""
    rows = kept(encode(df, spec), "pairs")
    small = _small(rows, MOST_PAIR_ROWS)
    w = [[chain_weight(a[1], b[1], spec.steps) for b in small] for a in small]
    found = [(small[i][0], str(c)) for c, p in enumerate(best_pairs(w)[1]) for i in p]
    return recode(rows, df.sparkSession.createDataFrame(found, "rid long, cluster string"), spec)


def break_cluster(rows: list[int], least: int) -> list[list[int]]:
    """A cluster as several of `least` to 2 * least - 1 rows: no dearer, since parts agree wherever the whole does."""
    n = max(1, len(rows) // least)
    size, extra = divmod(len(rows), n)
    out, at = [], 0
    for i in range(n):
        out.append(rows[at : at + size + (i < extra)])
        at += len(out[-1])
    return out


__all__ = ["best_pairs", "break_cluster", "chop", "cluster_levels", "drop_identifiers", "full_domain", "greedy_cover", "pairs_only", "suppress_all"]
