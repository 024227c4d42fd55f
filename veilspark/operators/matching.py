"""Matchings of least cost in sparse general graphs, and the factors for k = 2 and k = 3 that follow from them.

The linear program behind it has a price for each vertex and one for each shrunk odd cycle; an edge's slack is its cost minus
the prices at its ends (plus those of the cycles that hold both). Trees of alternating edges grow from exposed vertices; all
edges' slacks are looked at at once, as arrays, and every tight one is used before prices move again. Costs are taken four
times, prices start even: so the half slacks between two trees are whole numbers.

Prices at the end prove the optimum, also against edges that were left out: one whose cost is no less than the prices at its
ends can't improve anything. `factor2` uses that to begin with few edges and to add only those that may matter.
"""

from __future__ import annotations

import numpy as np

_FREE, _OUTER, _INNER = 0, 1, 2


class _Knot:
    """A vertex, or an odd cycle of knots that acts as one. `base` is its vertex that is matched outside, or exposed."""

    __slots__ = ("base", "label", "leaves", "links", "number", "owner", "parts", "price", "up")

    def __init__(self, number: int, leaves: list[int], base: int, parts: list[_Knot], links: list[tuple[int, int]]):
        self.number, self.leaves, self.base, self.parts, self.links = number, leaves, base, parts, links
        self.price, self.label, self.owner = 0, _FREE, None
        self.up: tuple[int, int] | None = None  # (vertex of the knot that it hangs on, own vertex)


class Matcher:
    """Edges `u`, `v` with integer `cost`; `perfect` asks for all vertices, else vertices may stay exposed at no cost."""

    def __init__(self, n: int, u, v, cost, perfect: bool = True, prices: np.ndarray | None = None, mates: list[tuple[int, int]] = ()):
        self.n, self.perfect = n, perfect
        self.u, self.v = np.asarray(u, np.int64), np.asarray(v, np.int64)
        self.cost = 4 * np.asarray(cost, np.int64)
        if prices is not None:
            self.y = np.asarray(prices, np.int64).copy()
        elif perfect:
            low = np.full(n, np.iinfo(np.int64).max)
            np.minimum.at(low, self.u, self.cost // 4)
            np.minimum.at(low, self.v, self.cost // 4)
            self.y = 2 * np.where(low == np.iinfo(np.int64).max, 0, low)
        else:  # all start alike, so that all exposed vertices reach the price 0 at one time
            self.y = np.full(n, 2 * min(0, int(self.cost.min()) // 4 if len(self.cost) else 0), np.int64)
        self.mate = [-1] * n
        self.knots = {i: _Knot(i, [i], i, [], []) for i in range(n)}
        self.vertices = [self.knots[i] for i in range(n)]
        self.top = np.arange(n)
        self.label = np.zeros(n, np.int8)
        self.next = n
        for a, b in mates:
            self.mate[a], self.mate[b] = b, a
        if prices is None:
            for e in np.nonzero(self.cost == self.y[self.u] + self.y[self.v])[0].tolist():
                a, b = int(self.u[e]), int(self.v[e])
                if self.mate[a] < 0 and self.mate[b] < 0 and a != b:
                    self.mate[a], self.mate[b] = b, a

    def at(self, vertex: int) -> _Knot:
        return self.knots[int(self.top[vertex])]

    def mark(self, knot: _Knot, label: int, up: tuple[int, int] | None) -> None:
        knot.label, knot.up = label, up
        self.label[knot.leaves] = label

    def lift(self, knot: _Knot) -> None:
        """Make a knot one of the outermost."""
        knot.owner = None
        self.knots[knot.number] = knot
        self.top[knot.leaves] = knot.number

    def rebase(self, knot: _Knot, vertex: int) -> None:
        """Match the inside of a knot so that `vertex` is left to be matched outside."""
        knot.base = vertex
        if not knot.parts:
            return
        part = self.vertices[vertex]
        while part.owner is not knot:
            part = part.owner
        i = knot.parts.index(part)
        knot.parts = knot.parts[i:] + knot.parts[:i]
        knot.links = knot.links[i:] + knot.links[:i]
        self.rebase(part, vertex)
        for j in range(1, len(knot.parts), 2):
            a, b = knot.links[j]
            if self.mate[a] != b or self.mate[b] != a or knot.parts[j].base != a or knot.parts[j + 1].base != b:
                self.mate[a], self.mate[b] = b, a
                self.rebase(knot.parts[j], a)
                self.rebase(knot.parts[j + 1], b)

    def trail(self, knot: _Knot) -> list[_Knot]:
        """A knot of a tree and all above it."""
        out = [knot]
        while out[-1].up is not None:
            out.append(self.at(out[-1].up[0]))
        return out

    def enlarge(self, s: int, t: int) -> None:
        """Turn over the edges between s and its root: s gets the mate t."""
        while True:
            knot = self.at(s)
            up = knot.up
            self.rebase(knot, s)
            self.mate[s] = t
            if up is None:
                return
            inner = self.at(up[0])
            above, own = inner.up
            self.rebase(inner, own)
            self.mate[own] = above
            s, t = above, own

    def shrink(self, u: int, v: int, left: list[_Knot], right: list[_Knot], root: _Knot) -> None:
        """Make one knot of the cycle that the edge (u, v) closes; left and right hold the knots below root, upwards."""
        parts, links = [root], []
        for k in reversed(left):
            links.append(k.up)
            parts.append(k)
        links.append((u, v))
        for k in right:
            parts.append(k)
            links.append((k.up[1], k.up[0]))
        ring = _Knot(self.next, [x for p in parts for x in p.leaves], root.base, parts, links)
        self.next += 1
        for p in parts:
            del self.knots[p.number]
        self.lift(ring)
        for p in parts:
            p.owner = ring
        self.mark(ring, _OUTER, root.up)

    def dissolve(self, ring: _Knot) -> None:
        """Put the parts of an inner ring without a price in its place: an even way through it stays in the tree."""
        up = ring.up
        entry = self.vertices[up[1]]
        while entry.owner is not ring:
            entry = entry.owner
        i, parts, links, n = ring.parts.index(entry), ring.parts, ring.links, len(ring.parts)
        del self.knots[ring.number]
        for p in parts:
            self.lift(p)
            self.mark(p, _FREE, None)
        self.mark(entry, _INNER, up)
        step = -1 if i % 2 == 0 else 1
        label = _OUTER
        while i % n:
            a, b = links[i] if step > 0 else links[i - 1][::-1]
            i += step
            self.mark(parts[i % n], label, (a, b))
            label = _INNER if label == _OUTER else _OUTER

    def use(self, u: int, v: int) -> bool:
        """Use a tight edge from an outer vertex; True if the matching grew."""
        a, b = self.at(u), self.at(v)
        if a is b:
            return False
        if a.label != _OUTER:
            u, v, a, b = v, u, b, a
        if a.label != _OUTER or b.label == _INNER:
            return False
        if b.label == _FREE:
            mate = self.mate[b.base]
            self.mark(b, _INNER, (u, v))
            self.mark(self.at(mate), _OUTER, (b.base, mate))
            return False
        left, right = self.trail(a), self.trail(b)
        if left[-1] is not right[-1]:
            self.enlarge(u, v)
            self.enlarge(v, u)
            return True
        root = None
        while left and right and left[-1] is right[-1]:
            root = left.pop()
            right.pop()
        self.shrink(u, v, left, right, root)
        return False

    def grow(self) -> bool:
        """Grow trees until the matching has one edge more; False if it is done."""
        roots = []
        for k in self.knots.values():
            k.label, k.up = _FREE, None
            if self.mate[k.base] < 0:
                roots.append(k)
        self.label[:] = _FREE
        if len(roots) < (2 if self.perfect else 1):
            if self.perfect and roots:
                raise ValueError("no perfect matching")
            return False
        for k in roots:
            self.mark(k, _OUTER, None)
        while True:
            lu, lv = self.label[self.u], self.label[self.v]
            slack = self.cost - self.y[self.u] - self.y[self.v]
            across = self.top[self.u] != self.top[self.v]
            both = across & (lu == _OUTER) & (lv == _OUTER)
            one = across & ((lu == _OUTER) & (lv == _FREE) | (lu == _FREE) & (lv == _OUTER))
            ready = np.nonzero((both | one) & (slack == 0))[0]
            if ready.size:
                for e in ready.tolist():
                    if self.use(int(self.u[e]), int(self.v[e])):
                        return True
                continue
            steps = []
            if both.any():
                steps.append(int(slack[both].min()) // 2)
            if one.any():
                steps.append(int(slack[one].min()))
            rings = [k for k in self.knots.values() if k.parts and k.label]
            steps += [k.price // 2 for k in rings if k.label == _INNER]
            limit = None if self.perfect else -int(self.y[roots[0].base])
            if limit is not None:
                steps.append(limit)
            if not steps:
                raise ValueError("no perfect matching")
            d = min(steps)
            if limit is not None and d == limit:
                self.y[self.label == _OUTER] += d
                self.y[self.label == _INNER] -= d
                return False
            self.y[self.label == _OUTER] += d
            self.y[self.label == _INNER] -= d
            for k in rings:
                k.price += 2 * d if k.label == _OUTER else -2 * d
                if k.label == _INNER and k.price == 0:
                    self.dissolve(k)

    def run(self) -> list[tuple[int, int]]:
        while self.grow():
            pass
        return sorted((i, m) for i, m in enumerate(self.mate) if m > i)


def _edges(cost: list[list[int | None]]) -> tuple[list[int], list[int], list[int]]:
    n = len(cost)
    found = [(i, j, cost[i][j]) for i in range(n) for j in range(i + 1, n) if cost[i][j] is not None]
    return tuple(list(c) for c in zip(*found, strict=True)) if found else ([], [], [])


def greatest_matching(weight: list[list[int]]) -> list[tuple[int, int]]:
    """Pairs (i < j) of a matching with the greatest total of positive integer weights; 0 is no edge."""
    u, v, w = _edges([[x or None for x in row] for row in weight])
    return Matcher(len(weight), u, v, [-x for x in w], perfect=False).run()


def least_perfect_matching(cost: list[list[int | None]]) -> list[tuple[int, int]]:
    """Pairs of a perfect matching with the least total cost; None is no edge. Raises ValueError where there is none."""
    return Matcher(len(cost), *_edges(cost)).run()


def cover(n: int, u: list[int], v: list[int], gain: list[int]) -> list[tuple[int, int]]:
    """The pairs of a cheapest edge cover: each vertex that is in none of them hangs on its nearest one.

    `gain` of an edge is what it saves against two vertices that hang on their nearest ones; only positive gains matter. In a
    metric a cheapest cover is no dearer than the cheapest subgraph with degrees 1 and 2: two leaves of a star can be joined.
    """
    return Matcher(n, u, v, [-g for g in gain], perfect=False).run()


def factor12_by_matching(w: list[list[int]], alone: list[int | None]) -> tuple[int, list[list[int]]]:
    """As factors.best_factor12, for distances `w`: the weight, and edges, paths of two edges and vertices alone."""
    n = len(w)
    near = []
    for i in range(n):
        options = [(w[i][j], 1, j) for j in range(n) if j != i]
        if alone[i] is not None:
            options.append((alone[i], 0, -1))
        if not options:
            return -1, []
        near.append(min(options))
    edges = [(i, j, near[i][0] + near[j][0] - w[i][j]) for i in range(n) for j in range(i + 1, n) if near[i][0] + near[j][0] > w[i][j]]
    pairs = cover(n, *([list(c) for c in zip(*edges, strict=True)] if edges else ([], [], [])))
    total, stars = stars_of(n, pairs, {i: near[i][2] for i in range(n)}, lambda a, b: w[a][b])
    return total + sum(near[s[0]][0] for s in stars if len(s) == 1), stars


def stars_of(n: int, pairs: list[tuple[int, int]], near: dict[int, int], w) -> tuple[int, list[list[int]]]:
    """(weight, parts) of a cheapest cover with degrees 1 and 2: vertices that are in no pair hang on near[i] (-1: stay alone).

    Leaves of a star beyond the second are joined two by two.
    """
    home: dict[int, list[int]] = {}
    taken = {x for p in pairs for x in p}
    single = []
    for i in range(n):
        if i not in taken:
            if near[i] < 0:
                single.append([i])
            else:
                home.setdefault(near[i], []).append(i)
    total, parts = 0, []

    def path(part: list[int]) -> int:
        return min(sum(w(c, x) for x in part) for c in part)

    def star(centre: int, leaves: list[int]) -> None:
        nonlocal total
        while len(leaves) > 2:
            a = leaves.pop()
            b = min(leaves, key=lambda x: (w(a, x), x))
            leaves.remove(b)
            parts.append(sorted((a, b)))
            total += w(a, b)
        parts.append(sorted([centre, *leaves]))
        total += path(parts[-1])

    for a, b in pairs:
        x, y = home.pop(a, []), home.pop(b, [])
        if x and y:  # then the pair itself costs nothing
            star(a, x)
            star(b, y)
        else:
            centre, leaf, more = (a, b, x) if x else (b, a, y)
            star(centre, [leaf, *more])
    for centre, leaves in sorted(home.items()):  # only where distances are 0 do leaves hang on each other
        met = {centre, *leaves}
        single = [s for s in single if s != [centre]]
        for part in [p for p in parts if met.intersection(p)]:
            parts.remove(part)
            total -= path(part)
            met.update(part)
        star(centre, sorted(met - {centre}))
    return total, parts + single


def factor2(w: np.ndarray, first: int = 6) -> tuple[int, list[list[int]], np.ndarray]:
    """The least weight of disjoint cycles of three or more vertices through all, the cycles, and the vertices' prices.

    Each edge has a node at either end, joined at no cost: matched to each other, the edge is out; else either node takes one
    of the two places of its vertex, for half the edge's weight. Begins with the `first` nearest edges of each vertex and adds
    those that the prices don't rule out, until there is none. Prices are in units of the weights: an edge (also to another
    block's vertex) with w[i][j] >= price[i] + price[j] can't make it cheaper.
    """
    w = np.asarray(w, np.int64)
    n = len(w)
    if n < 3:
        return -1, [], np.zeros(n)
    order = np.argsort(w + np.where(np.eye(n, dtype=bool), w.max() + 1, 0), axis=1, kind="stable")
    chosen = np.zeros((n, n), bool)
    rows = np.repeat(np.arange(n), min(first, n - 1))
    chosen[rows, order[:, : min(first, n - 1)].ravel()] = True
    ring = np.arange(n)  # a cycle through all, so that there is some answer
    chosen[ring, np.roll(ring, 1)] = True
    chosen |= chosen.T
    while True:
        i, j = np.nonzero(np.triu(chosen, 1))
        m = i.size
        a, b = 2 * n + 2 * np.arange(m), 2 * n + 2 * np.arange(m) + 1
        x = w[i, j]
        low = np.full(n, np.iinfo(np.int64).max)
        np.minimum.at(low, i, x)
        np.minimum.at(low, j, x)
        # all costs are doubled, so that half a weight is whole; the matcher's prices are four times that
        u = np.concatenate([a, 2 * i, 2 * i + 1, 2 * j, 2 * j + 1])
        v = np.concatenate([b, a, a, b, b])
        cost = np.concatenate([np.zeros(m, np.int64), x, x, x, x])
        prices = np.concatenate([np.repeat(4 * low, 2), np.zeros(2 * m, np.int64)])
        solver = Matcher(n * 2 + 2 * m, u, v, cost, prices=prices, mates=list(zip(a.tolist(), b.tolist(), strict=True)))
        pairs = solver.run()
        price = np.maximum(solver.y[0 : 2 * n : 2], solver.y[1 : 2 * n : 2])
        worth = (8 * w < price[:, None] + price[None, :]) & ~chosen & ~np.eye(n, dtype=bool)
        if not worth.any():
            break
        chosen |= worth
    near: list[list[int]] = [[] for _ in range(n)]
    total = 0
    for p, q in pairs:
        if p < 2 * n:
            e = (q - 2 * n) // 2
            near[p // 2].append(int(j[e]) if p // 2 == i[e] else int(i[e]))
            total += int(x[e])
    out, met = [], set()
    for s in range(n):
        if s not in met:
            cycle, at = [], s
            while at is not None:
                met.add(at)
                cycle.append(at)
                at = next((y for y in near[at] if y not in met), None)
            out.append(cycle)
    return total // 2, out, price / 8


def factor2_by_matching(w: list[list[int]]) -> tuple[int, list[list[int]]]:
    """As factors.best_factor2, for larger blocks."""
    total, cycles, _ = factor2(np.array(w, np.int64))
    return total, cycles
