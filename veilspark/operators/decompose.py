"""Trees of the forest cut into pieces of k to max(2k-1, 3k-5) rows, no edge used twice.

Hub packing, bottom up: a vertex collects what its children pass up (fewer than k rows each) and its own further rows, closes a
group whenever k are together, and passes the rest on with itself. A closed group meets around a copy of the vertex that
weighs nothing. What is left at the root joins a group that met around one of its vertices; if that is more than a piece may
hold, the joined tree, which holds all its vertices, is split once more at an edge or a vertex.
"""

from __future__ import annotations

from collections.abc import Iterable


def most_rows(k: int) -> int:
    return max(2 * k - 1, 3 * k - 5)


def split_tree(adjacent: dict[int, list[int]], k: int) -> tuple[list[int], list[int]]:
    """Two sides of at least k vertices of a tree with more than most_rows(k); all its vertices are rows.

    A walk towards the largest branch ends at an edge that leaves k on both sides, or at a vertex whose branches divide.
    """
    n = len(adjacent)
    if n <= most_rows(k):
        raise ValueError("small enough already")

    def branch(v: int, above: int) -> list[int]:
        out, stack = [], [(v, above)]
        while stack:
            x, p = stack.pop()
            out.append(x)
            stack += [(y, x) for y in adjacent[x] if y != p]
        return out

    u = min(adjacent)
    while True:
        branches = sorted((branch(v, u) for v in adjacent[u]), key=lambda b: (-len(b), b[0]))
        largest = branches[0]
        s, v = len(largest), largest[0]
        rest = [u, *(x for b in branches[1:] for x in b)]
        if s >= k and n - s >= k:
            return largest, rest
        if n - s == k - 1:
            return [*rest, v], largest[1:]
        if s == k - 1:
            return [*largest, u], rest[1:]
        if s < k - 1:
            side: list[int] = []
            while len(side) < k - 1:
                side += branches.pop(0)
            other = [x for b in branches for x in b]
            return ([*side, u], other) if len(side) == k - 1 else (side, [*other, u])
        u = v


def pack_tree(counts: dict[int, int], out: dict[int, tuple[int, int]], k: int) -> list[list[tuple[int, int]]]:
    """Pieces of one component: lists of (vertex, place of the row in the vertex, from 0).

    `counts`: rows of each vertex (those that take part); `out`: (dst, weight) of every vertex but the sink.
    """
    below: dict[int, list[tuple[int, int]]] = {v: [] for v in counts}
    for s, (d, w) in out.items():
        below[d].append((w, s))
    root = next(v for v in counts if v not in out)
    order, stack = [], [root]
    while stack:
        v = stack.pop()
        order.append(v)
        stack += [c for _, c in below[v]]
    passed: dict[int, list[tuple[int, int]]] = {}
    closed: list[list[tuple[int, int]]] = []
    met_at: list[int] = []
    for v in reversed(order):
        items = [[(v, i)] for i in range(1, counts[v])] + [passed.pop(c) for _, c in sorted(below[v]) if c in passed]
        group: list[tuple[int, int]] = []
        for item in items:
            group += item
            if len(group) >= k:
                closed.append(group)
                met_at.append(v)
                group = []
        group.append((v, 0))
        if len(group) >= k:
            closed.append(group)
            met_at.append(v)
        else:
            passed[v] = group
    left = passed.pop(root, None)
    if left is None:
        return closed
    inside = {v for v, i in left if i == 0}
    # a group around a vertex that is left, or one that holds a child of such a vertex
    at = next((i for i in range(len(closed) - 1, -1, -1) if met_at[i] in inside), None)
    if at is None:
        at = next((i for i in range(len(closed) - 1, -1, -1) if closed[i][-1] == (met_at[i], 0) and met_at[i] in out and out[met_at[i]][0] in inside), None)
    if at is None:
        raise ValueError("the component has fewer than k rows")
    joined = [*closed.pop(at), *left]
    if len(joined) <= most_rows(k):
        return [*closed, joined]
    name = {row: i for i, row in enumerate(joined)}
    adjacent: dict[int, list[int]] = {i: [] for i in range(len(joined))}
    for (v, i), n in name.items():
        up = (v, 0) if i else (out[v][0], 0) if v in out else None
        if up in name:
            adjacent[n].append(name[up])
            adjacent[name[up]].append(n)
    return closed + [[joined[i] for i in side] for side in split_tree(adjacent, k)]


def rows_taking_part(c: int, k: int) -> int:
    """Rows of a vertex that may be mixed with others'; 2k of a class of 3k or more, whose rest stays a class of its own."""
    return c if c < 3 * k else 2 * k


def assign(vertices: Iterable[tuple[int, int]], out: dict[int, tuple[int, int]], k: int) -> list[tuple[int, int, int]]:
    """(vertex, row place, piece number) for the vertices (id, rows) of one component."""
    counts = {v: rows_taking_part(c, k) for v, c in vertices}
    return [(v, i, n) for n, piece in enumerate(pack_tree(counts, {v: e for v, e in out.items() if v in counts}, k)) for v, i in piece]
