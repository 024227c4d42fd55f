"""The algorithms for k = 2 and k = 3: cheapest subgraphs with degrees 1 or 2, and with all degrees 2, cut into clusters.

Both look at all rows and fall into blocks that are proved independent:

* k = 2. Distances are a metric, so a cheapest subgraph with degrees 1 and 2 weighs as much as a cheapest edge cover: every row
  hangs on its nearest one, but for the pairs of a matching with the greatest gain, nn(a) + nn(b) - w(a, b). Rows with a twin
  have nn = 0 and gain nothing; so blocks are the components of edges with a positive gain between vectors of one row.
* k = 3. Of a class with many rows three are enough: two ways through it can be joined without being longer, and the rest can be
  put beside the three at no cost. Blocks are solved with prices for their vertices (matching.factor2); an edge between blocks
  whose weight is below its ends' prices joins them, and where there is no such edge the union of the blocks' optima is the
  optimum of the whole.

A block beyond `MAX_BLOCK_2` or `MAX_BLOCK_3` rows, which one task would hold, is cut; `exact` then is False and no ratio is
claimed. Clusters cost three times the subgraph's weight at most, exact or not.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

from .components import components
from .encode import weight
from .matching import cover, factor2
from .neighbours import MOST_FOR_PAIRS, at_nodes, cheap_nodes

#: Rows of a block that one task solves; larger blocks are cut.
MAX_BLOCK_2, MAX_BLOCK_3 = 2_000, 600
#: Rounds in which blocks of the k = 3 algorithm are joined.
MOST_JOINS = 12


def chain_weight(a: Sequence[Sequence[str]], b: Sequence[Sequence[str]], steps: Sequence[int]) -> int:
    return sum(s * sum(x != y for x, y in zip(p, q, strict=True)) for p, q, s in zip(a, b, steps, strict=True))


def best_factor12(w: list[list[int]], alone: list[int | None]) -> tuple[int, list[list[int]]]:
    """The cheapest cover of all vertices by single edges, paths of two edges, and vertices alone where `alone` has a price.

    That is the cheapest subgraph with degrees 1 or 2 after edges between two vertices of degree 2 are left out. Returns its
    weight and components; -1 where vertices can't be covered.
    """
    n = len(w)
    best: list[int | None] = [None] * (1 << n)
    how: list[tuple[int, ...]] = [()] * (1 << n)
    best[0] = 0
    for mask in range(1 << n):
        now = best[mask]
        if now is None:
            continue
        free = [i for i in range(n) if not mask >> i & 1]
        if not free:
            break
        i, rest = free[0], free[1:]
        options: list[tuple[int, tuple[int, ...]]] = []
        if alone[i] is not None:
            options.append((alone[i], (i,)))
        for x, j in enumerate(rest):
            options.append((w[i][j], (i, j)))
            for m in rest[x + 1 :]:
                a, b, c = w[i][j], w[j][m], w[i][m]
                options.append((a + b + c - max(a, b, c), (i, j, m)))
        for cost, members in options:
            to = mask
            for v in members:
                to |= 1 << v
            if best[to] is None or now + cost < best[to]:
                best[to], how[to] = now + cost, members
    mask, parts = (1 << n) - 1, []
    if best[mask] is None:
        return -1, []
    total = best[mask]
    while mask:
        parts.append(list(how[mask]))
        for v in how[mask]:
            mask &= ~(1 << v)
    return total, parts


def best_factor2(w: list[list[int]]) -> tuple[int, list[list[int]]]:
    """The cheapest set of disjoint cycles of three or more vertices through all of them, each as its vertices in order."""
    n = len(w)
    full = (1 << n) - 1
    if n < 3:
        return -1, []
    path: dict[tuple[int, int], tuple[int, int]] = {}
    cycle: dict[int, tuple[int, int]] = {}
    for s in range(n):  # cycles whose least vertex is s
        path = {(1 << s, s): (0, -1)}
        layer = [(1 << s, s)]
        while layer:
            following = []
            for mask, v in layer:
                cost = path[mask, v][0]
                if mask.bit_count() >= 3 and (mask not in cycle or cost + w[v][s] < cycle[mask][0]):
                    order, at, m = [], v, mask
                    while at >= 0:
                        order.append(at)
                        m, at = m & ~(1 << at), path[m, at][1]
                    cycle[mask] = (cost + w[v][s], tuple(order[::-1]))
                for u in range(s + 1, n):
                    if not mask >> u & 1:
                        key = (mask | 1 << u, u)
                        if key not in path:
                            following.append(key)
                        if key not in path or cost + w[v][u] < path[key][0]:
                            path[key] = (cost + w[v][u], v)
            layer = following
    best: dict[int, tuple[int, int]] = {0: (0, 0)}
    for mask in range(1, full + 1):
        low = mask & -mask
        sub, found = mask, None
        while sub:
            if sub & low and sub in cycle and mask ^ sub in best:
                cost = cycle[sub][0] + best[mask ^ sub][0]
                if found is None or cost < found[0]:
                    found = (cost, sub)
            sub = (sub - 1) & mask
        if found:
            best[mask] = found
    if full not in best:
        return -1, []
    mask, out = full, []
    while mask:
        out.append(list(cycle[best[mask][1]][1]))
        mask ^= best[mask][1]
    return best[full][0], out


def cut_sizes(length: int) -> list[int]:
    """Cluster sizes for a cycle: kept whole up to 5, else threes with one four or two."""
    if length <= 5:
        return [length]
    x, rest = divmod(length, 3)
    return [3] * (x - rest) + [4] * rest


def cut_cycle(order: list[int], price: Callable[[list[int]], int]) -> tuple[int, list[list[int]]]:
    """The cheapest division of a cycle into neighbours of the sizes that its length asks for, over all rotations and orders."""
    n = len(order)
    if n <= 5:
        return price(order), [order]
    fours = cut_sizes(n).count(4)
    best: tuple[int, list[list[int]]] | None = None
    for start in range(min(n, 4)):  # some cluster holds or follows the first vertex
        turned = order[start:] + order[:start]
        table: dict[tuple[int, int], tuple[int, list[list[int]]]] = {(0, 0): (0, [])}
        for at in range(n):
            for f in range(fours + 1):
                if (at, f) not in table:
                    continue
                cost, parts = table[at, f]
                for size in (3, 4):
                    g = f + (size == 4)
                    if at + size <= n and g <= fours:
                        new = cost + price(turned[at : at + size])
                        if (at + size, g) not in table or new < table[at + size, g][0]:
                            table[at + size, g] = (new, [*parts, turned[at : at + size]])
        if (n, fours) in table and (best is None or table[n, fours][0] < best[0]):
            best = table[n, fours]
    assert best is not None
    return best


def cut_price(w: list[list[int]], objective: str, q: Sequence = (), steps: Sequence[int] = ()) -> Callable[[list[int]], int]:
    """kept: weight of the cycle's edges inside clusters; charged: that times each cluster's rows; stars: what the cluster costs."""

    def price(part: list[int]) -> int:
        if objective == "stars":
            levels = [next((v for v in range(len(q[part[0]][j])) if len({q[i][j][v] for i in part}) == 1), len(q[part[0]][j])) for j in range(len(steps))]
            return len(part) * sum(s * v for s, v in zip(steps, levels, strict=True))
        kept = sum(w[a][b] for a, b in zip(part, part[1:], strict=False))
        if len(part) <= 5 and len(part) >= 3 and objective == "whole":
            kept += w[part[-1]][part[0]]
        return kept * (len(part) if objective == "charged" else 1)

    if objective not in ("kept", "charged", "whole", "stars"):
        raise ValueError(f"unknown objective {objective}")
    return price


def pairs_under(verts: DataFrame, spec: QuasiSpec, unit: int = 1) -> DataFrame:
    """a, b (a < b), w of the pairs of `verts` (sig, q, y) with unit * w < y(a) + y(b).

    Beyond `MOST_FOR_PAIRS` vectors they meet at lattice nodes that cost less than that, each pair at its own node only.
    """
    n, high = verts.agg(F.count("*"), F.coalesce(F.max("y"), F.lit(0))).first()
    short = lambda w, a, b: w * unit < F.col(f"{a}.y") + F.col(f"{b}.y")
    x, y = verts.alias("x"), verts.alias("y")
    w = weight(F.col("x.q"), F.col("y.q"), spec.steps)
    if n <= MOST_FOR_PAIRS:
        pairs = x.join(y, F.col("x.sig") < F.col("y.sig"))
        return pairs.where(short(w, "x", "y")).select(F.col("x.sig").alias("a"), F.col("y.sig").alias("b"), w.alias("w"))
    nodes = cheap_nodes(spec, 2 * high // unit)
    spread = at_nodes(verts, nodes).where(F.col("w") * unit < F.col("y") + high).withColumnRenamed("w", "cost")
    x, y = spread.alias("x"), spread.alias("y")
    met = x.join(y, (F.col("x.node") == F.col("y.node")) & (F.col("x.key") == F.col("y.key")) & (F.col("x.sig") < F.col("y.sig")))
    met = met.where(short(F.col("x.cost"), "x", "y") & (w == F.col("x.cost")))
    return met.select(F.col("x.sig").alias("a"), F.col("y.sig").alias("b"), F.col("x.cost").alias("w"))


def _cut_blocks(blocks: DataFrame, rows: str, most: int) -> tuple[DataFrame, bool]:
    """`blocks` (sig, block, ...) with blocks of more than `most` rows cut by ids into ones that are not, and whether none was."""
    sized = blocks.groupBy("block").agg(F.sum(rows).alias("n_"))
    large = sized.where(F.col("n_") > most)
    if large.isEmpty():
        return blocks.select(*blocks.columns, F.lit(0).alias("part")), True
    run = Window.partitionBy("block").orderBy("sig").rowsBetween(Window.unboundedPreceding, 0)
    half = most // 2  # parts hold between a half and the whole of `most` but for the last, which takes less
    cut = blocks.join(large.select("block", "n_"), "block", "left").withColumn("part", F.when(F.col("n_").isNull(), 0).otherwise(F.least(F.floor((F.sum(rows).over(run) - 1) / half), F.floor(F.col("n_") / half) - 1)).cast("int"))
    return cut.drop("n_"), False


def two_anonymous(sigs: DataFrame, near: DataFrame, spec: QuasiSpec) -> tuple[DataFrame, bool, int]:
    """The k = 2 algorithm: places (sig, place, piece), whether the subgraph is the optimum, its scaled weight."""
    import pandas as pd

    nearest = near.where("rank = 1").select(F.col("src").alias("sig"), F.col("dst").alias("on"), F.col("w").alias("y"))
    lone = kept(sigs.where("c = 1").join(nearest, "sig").select("sig", "q", "on", "y"), "lone")
    edges = kept(pairs_under(lone, spec), "gains")
    comp = components(edges.select(F.col("a").alias("src"), F.col("b").alias("dst")), kept).select(F.col("node").alias("sig"), F.col("comp").alias("block"), F.lit(1).alias("one"))
    parts, exact = _cut_blocks(kept(comp, "blocks"), "one", MAX_BLOCK_2)
    parts = kept(parts, "parts")
    near_of = lone.select("sig", "y")
    side = lambda n: parts.join(near_of, "sig").select(F.col("sig").alias(n), F.col("block").alias(f"{n}_block"), F.col("part").alias(f"{n}_part"), F.col("y").alias(f"{n}_y"))
    inside = edges.join(side("a"), "a").join(side("b"), "b").where("a_block = b_block and a_part = b_part")
    inside = inside.select("a", "b", "w", (F.col("a_y") + F.col("b_y") - F.col("w")).alias("gain"), F.col("a_block").alias("block"), F.col("a_part").alias("part"))

    def match(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["a", "b"])
        ids = np.unique(np.concatenate([pdf["a"], pdf["b"]]))
        u, v = np.searchsorted(ids, pdf["a"]), np.searchsorted(ids, pdf["b"])
        w = {(x, y): z for x, y, z in zip(u.tolist(), v.tolist(), pdf["w"].tolist(), strict=True)}
        found = cover(len(ids), u, v, pdf["gain"].to_numpy())
        return pd.DataFrame([(int(ids[x]), int(ids[y]), w[x, y]) for x, y in found], columns=["a", "b", "w"])

    pairs = kept(inside.groupBy("block", "part").applyInPandas(match, "a long, b long, w long"), "pairs")
    while not exact:  # where blocks were cut, edges that gain something may be left: those that are best at both ends are taken
        met = pairs.select(F.explode(F.array("a", "b")).alias("sig"))
        gains = edges.join(near_of.select(F.col("sig").alias("a"), F.col("y").alias("a_y")), "a").join(near_of.select(F.col("sig").alias("b"), F.col("y").alias("b_y")), "b")
        open_ = gains.join(met.withColumnRenamed("sig", "a"), "a", "left_anti").join(met.withColumnRenamed("sig", "b"), "b", "left_anti").select("a", "b", "w", F.struct((F.col("a_y") + F.col("b_y") - F.col("w")).alias("gain"), (-F.col("a")).alias("a"), (-F.col("b")).alias("b")).alias("e"))
        best = open_.select(F.explode(F.array("a", "b")).alias("sig"), "e").groupBy("sig").agg(F.max("e").alias("e"))
        more = open_.join(best.select(F.col("sig").alias("a"), "e"), ["a", "e"]).join(best.select(F.col("sig").alias("b"), "e"), ["b", "e"]).select("a", "b", "w")
        more = kept(more, "more")
        if more.isEmpty():
            break
        pairs = kept(pairs.unionByName(more), "pairs")
    taken = pairs.select(F.explode(F.array("a", "b")).alias("sig"))
    leaves = lone.join(taken, "sig", "left_anti").select("sig", "on", F.col("y").alias("w"))
    # leaves of one centre are joined two by two, within salts first; of each centre at most one is left to hang on it
    order = Window.partitionBy("on", "salt").orderBy("sig")
    salted = leaves.withColumn("salt", F.pmod(F.xxhash64("sig"), F.lit(16)))
    salted = salted.withColumn("i", F.row_number().over(order)).withColumn("n", F.count("*").over(Window.partitionBy("on", "salt")))
    odd = (F.col("i") == F.col("n")) & (F.col("n") % 2 == 1)
    first = salted.where(~odd).select("sig", F.concat_ws(" ", F.lit("leaves"), "on", "salt", F.floor((F.col("i") - 1) / 2)).alias("piece"), "w")
    rest = salted.where(odd).withColumn("i", F.row_number().over(Window.partitionBy("on").orderBy("sig"))).withColumn("n", F.count("*").over(Window.partitionBy("on")))
    second = rest.where(~odd).select("sig", F.concat_ws(" ", F.lit("leaves"), "on", F.lit("-"), F.floor((F.col("i") - 1) / 2)).alias("piece"), "w")
    hanging = kept(rest.where(odd).select("sig", "on", "w"), "hanging")
    # a pair with a leaf at one end is a path; with one at either end it is two pairs, and the edge between them is not needed
    ends = pairs.join(hanging.select(F.col("on").alias("a"), F.col("sig").alias("at_a"), F.col("w").alias("w_a")), "a", "left").join(hanging.select(F.col("on").alias("b"), F.col("sig").alias("at_b"), F.col("w").alias("w_b")), "b", "left")
    both = F.col("at_a").isNotNull() & F.col("at_b").isNotNull()
    ends = ends.select(F.concat_ws(" ", F.lit("pair"), "a").alias("p"), F.when(both, F.concat_ws(" ", F.lit("pair"), "b")).otherwise(F.concat_ws(" ", F.lit("pair"), "a")).alias("r"), "a", "b", "at_a", "at_b", (F.when(both, 0).otherwise(F.col("w")) + F.coalesce("w_a", F.lit(0)) + F.coalesce("w_b", F.lit(0))).alias("w"))
    ends = kept(ends, "ends")
    member = lambda sig, piece: F.struct(F.col(sig).alias("sig"), F.col(piece).alias("piece"))
    paired = ends.select(F.explode(F.array(member("a", "p"), member("at_a", "p"), member("b", "r"), member("at_b", "r"))).alias("m")).select("m.*").where("sig is not null")
    # leaves of classes: with a class of two all three are one piece, of a larger class one row goes
    hubs = hanging.join(sigs.where("c > 1").select(F.col("sig").alias("on"), "c"), "on")
    hub = F.concat_ws(" ", F.lit("hub"), "on")
    hub_rows = hubs.select(F.col("on").alias("sig"), F.explode(F.when(F.col("c") == 2, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))).alias("place"), hub.alias("piece"))
    alone = first.unionByName(second)
    places = alone.select("sig", "piece").unionByName(paired).unionByName(hubs.select("sig", hub.alias("piece"))).withColumn("place", F.lit(0)).select("sig", "place", "piece").unionByName(hub_rows)
    chains = alone.join(sigs.select("sig", "q"), "sig").groupBy("piece").agg(F.sort_array(F.collect_list(F.struct("sig", "q"))).alias("m"))
    joined = chains.select(weight(F.col("m")[0]["q"], F.col("m")[1]["q"], spec.steps).alias("w"))
    total = joined.unionByName(ends.select("w")).unionByName(hubs.select("w")).agg(F.coalesce(F.sum("w"), F.lit(0)).cast("long")).first()[0]
    return kept(places, "places"), exact, int(total)


def distances(q: Sequence[Sequence[Sequence[str]]], steps: Sequence[int]) -> np.ndarray:
    """Scaled weights between all pairs of label chains."""
    out = np.zeros((len(q), len(q)), np.int64)
    for j, step in enumerate(steps):
        for level in range(len(q[0][j]) if len(q) else 0):
            _, code = np.unique([str(x[j][level]) for x in q], return_inverse=True)
            out += step * (code[:, None] != code[None, :])
    return out


def three_anonymous(sigs: DataFrame, near: DataFrame, spec: QuasiSpec, objective: str = "kept") -> tuple[DataFrame, bool, int]:
    """The k = 3 algorithm: places (sig, place, piece), whether the cycles are the optimum, their scaled weight."""
    import pandas as pd

    steps = spec.steps
    verts = sigs.select("sig", "q", F.when(F.col("c") < 6, F.col("c")).otherwise(3).cast("int").alias("rows"))
    if verts.agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0] <= MAX_BLOCK_3:
        blocks, exact = kept(verts.select("*", F.lit(0).cast("long").alias("block"), F.lit(0).alias("part")), "blocks"), True
    else:  # only vectors with fewer than three rows need others
        small = near.where("rank <= 2").select("src", "dst")
        comp = components(small, kept)
        named = verts.join(comp.select(F.col("node").alias("sig"), "comp"), "sig", "left").select("sig", "q", "rows", F.coalesce("comp", "sig").alias("block"))
        blocks, exact = _cut_blocks(kept(named, "blocks"), "rows", MAX_BLOCK_3)
        blocks = kept(blocks, "parts")
    schema = "sig long, place int, piece string, weight long, first boolean, price long"

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("sig")
        rows = [(int(s), i) for s, n in zip(pdf["sig"], pdf["rows"], strict=True) for i in range(int(n))]
        w = distances([q for q, n in zip(pdf["q"], pdf["rows"], strict=True) for _ in range(int(n))], steps)
        if len(rows) < 3:  # only where a block was cut
            total, cycles, price = int(2 * w.max(initial=0)), [list(range(len(rows)))], np.zeros(len(rows))
        else:
            total, cycles, price = factor2(w)
        cost = cut_price(w.tolist(), objective, [q for q, n in zip(pdf["q"], pdf["rows"], strict=True) for _ in range(int(n))], steps)
        out = []
        for c in cycles:
            for p in cut_cycle(c, cost)[1] if len(c) >= 3 else [c]:
                name = "cycle {} {}".format(*min(rows[x] for x in p))
                out += [(*rows[x], name, total, False, int(round(8 * price[x]))) for x in p]
        found = pd.DataFrame(out, columns=["sig", "place", "piece", "weight", "first", "price"])
        found["first"] = found.index == 0
        return found

    solved = None
    for _ in range(MOST_JOINS):
        solved = kept(blocks.groupBy("block", "part").applyInPandas(solve, schema), "cycles")
        if not exact or blocks.select("block").distinct().count() < 2:
            break
        priced = blocks.join(solved.groupBy("sig").agg(F.max("price").alias("y")), "sig")
        home = blocks.select("sig", "block")
        short = pairs_under(priced.select("sig", "q", "y"), spec, 8).join(home.select(F.col("sig").alias("a"), F.col("block").alias("src")), "a").join(home.select(F.col("sig").alias("b"), F.col("block").alias("dst")), "b")
        short = kept(short.where("src <> dst").select("src", "dst").distinct(), "joins")
        if short.isEmpty():
            break
        comp = components(short, kept)
        merged = blocks.drop("part").join(comp.select(F.col("node").alias("block"), "comp"), "block", "left").select("sig", "q", "rows", F.coalesce("comp", "block").alias("block"))
        merged, whole = _cut_blocks(kept(merged, "merged"), "rows", MAX_BLOCK_3)
        if not whole:
            exact = False
            break
        blocks = kept(merged, "blocks")
    else:
        exact = False
    total = solved.where("first").agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
    return solved.select("sig", "place", "piece"), exact, int(total)


def clusters(sigs: DataFrame, near: DataFrame, spec: QuasiSpec, k: int, method: str, objective: str = "kept") -> tuple[DataFrame, bool, int]:
    """(places sig, place, piece; whether the subgraph is the optimum; its scaled weight). Rows without a place stay with their class."""
    need = 2 if method == "factor12" else 3
    if k != need:
        raise ValueError(f"{method} is for k = {need}")
    return two_anonymous(sigs, near, spec) if need == 2 else three_anonymous(sigs, near, spec, objective)


def factor_from_partition(w: list[list[int]], parts: list[list[int]], k: int) -> int:
    """The weight of a factor inside the clusters of a partition: for k = 2 an edge or the two lighter edges of a triple, for k = 3
    the cheapest cycle of each cluster. Larger clusters are broken up first, which costs nothing."""
    from .baselines import break_cluster

    total = 0
    for whole in parts:
        for p in break_cluster(list(whole), k):
            inner = [[w[a][b] for b in p] for a in p]
            total += best_factor12(inner, [None] * len(p))[0] if k == 2 else best_factor2(inner)[0]
    return total
