"""Packing of trees, factors, cuts and exact optima against enumeration and published guarantees."""

import random
from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from veilspark.operators import exact
from veilspark.operators.baselines import best_pairs, break_cluster
from veilspark.operators.decompose import assign, most_rows, pack_tree, split_tree
from veilspark.operators.audit import cycle_span
from veilspark.operators.factors import best_factor2, best_factor12, cut_cycle, cut_price, cut_sizes, factor_from_partition
from veilspark.operators.forest import grow
from veilspark.operators.matching import factor2_by_matching, factor12_by_matching, greatest_matching


def weights(v):
    return [[sum(x != y for x, y in zip(a, b, strict=True)) for b in v] for a in v]


def hidden(v, parts):
    return sum(len(p) * sum(len({v[i][j] for i in p}) > 1 for j in range(len(v[0]))) for p in parts)


def random_tree(r, n):
    mode = r.random()
    low = (lambda i: max(0, i - 2)) if mode < 0.4 else (lambda i: 0)
    high = (lambda i: i - 1) if mode < 0.8 else (lambda i: min(i - 1, 2))
    return {i: (r.randint(low(i), high(i)), r.randint(0, 5)) for i in range(1, n)}


def test_pieces_hold_all_rows_once_and_keep_their_bounds():
    r = random.Random(5)
    for _ in range(3000):
        k, n = r.randint(2, 7), r.randint(1, 40)
        counts = {i: r.choice([1, 1, 2, r.randint(1, 2 * k)]) for i in range(n)}
        if sum(counts.values()) < k:
            continue
        pieces = pack_tree(counts, random_tree(r, n), k)
        assert sorted(x for p in pieces for x in p) == sorted((v, i) for v in counts for i in range(counts[v]))
        assert all(k <= len(p) <= most_rows(k) for p in pieces)


@pytest.mark.parametrize("k", [3, 4, 5])
def test_spiders_don_t_defeat_packing(k):
    """A centre with four paths of k-1 rows: repeated plain splits get stuck on it."""
    out, counts, v = {}, {0: 1}, 0
    for _ in range(4):
        up = 0
        for _ in range(k - 1):
            v += 1
            counts[v], out[v], up = 1, (up, 1), v
    assert all(k <= len(p) <= most_rows(k) for p in pack_tree(counts, out, k))


def test_one_split_leaves_both_sides_large_enough():
    r = random.Random(6)
    for _ in range(1500):
        k = r.randint(2, 6)
        n = r.randint(most_rows(k) + 1, 40)
        adjacent = {i: [] for i in range(n)}
        for s, (d, _) in random_tree(r, n).items():
            adjacent[s].append(d)
            adjacent[d].append(s)
        a, b = split_tree(adjacent, k)
        assert sorted(a + b) == list(range(n)) and min(len(a), len(b)) >= k
    with pytest.raises(ValueError):
        split_tree({0: []}, 3)


def test_large_classes_keep_their_rest_to_themselves():
    found = assign([(0, 100), (1, 1)], {1: (0, 3)}, 4)
    assert len(found) == 2 * 4 + 1 and {v for v, _, _ in found} == {0, 1}


def test_forest_rounds_double_components():
    r = random.Random(7)
    for _ in range(300):
        k, n = r.randint(2, 7), r.randint(7, 40)
        v = [tuple(r.randint(0, 2) for _ in range(5)) for _ in range(n)]
        w = weights(v)
        near = {i: sorted((w[i][j], j) for j in range(n) if j != i)[: k - 1] for i in range(n)}
        out, comp, rounds = grow({i: 1 for i in range(n)}, near, k)
        sizes = {}
        for c in comp.values():
            sizes[c] = sizes.get(c, 0) + 1
        assert min(sizes.values()) >= k and len(out) == n - len(sizes)
        assert rounds <= (k - 1).bit_length()
        assert all((x, d) in near[s] for s, (d, x) in out.items())


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 1)] * 5), min_size=4, max_size=8))
def test_binary_factors_keep_their_promises(v):
    w = weights(v)
    total, parts = best_factor12(w, [None] * len(v))
    optimum = exact.exact_optimum(v, 2)[0]
    assert sorted(i for p in parts for i in p) == list(range(len(v)))
    assert 2 * total <= optimum and hidden(v, parts) <= 3 * total and hidden(v, parts) <= 1.5 * optimum
    assert best_pairs(w)[0] >= total
    total, cycles = best_factor2(w)
    cut = [p for c in cycles for p in cut_cycle(c, cut_price(w, "kept"))[1]]
    optimum = exact.exact_optimum(v, 3)[0]
    assert 3 * total <= 2 * optimum and hidden(v, cut) <= 3 * total and hidden(v, cut) <= 2 * optimum


def test_factors_inside_optimal_partitions():
    """The step from an optimum to a factor: half of it for k = 2, two thirds for k = 3, on binary vectors."""
    r = random.Random(12)
    for _ in range(40):
        v = [tuple(r.randint(0, 1) for _ in range(6)) for _ in range(r.randint(6, 9))]
        w = weights(v)
        for k, (a, b) in ((2, (2, 1)), (3, (3, 2))):
            cost, parts = exact.exact_optimum(v, k)
            assert a * factor_from_partition(w, parts, k) <= b * cost
        for cycle in best_factor2(w)[1]:
            places, length = cycle_span(v, cycle)
            assert 2 * places <= length


@pytest.mark.parametrize("n", [2, 5, 9, 12])
def test_matchings_equal_subset_programs(n):
    r = random.Random(n)
    for _ in range(40):
        v = [tuple(r.randint(0, 2) for _ in range(5)) for _ in range(n)]
        alone = [r.choice([None, r.randint(0, 4)]) for _ in range(n)]
        total, parts = factor12_by_matching(weights(v), alone)
        assert total == best_factor12(weights(v), alone)[0] and sorted(i for p in parts for i in p) == list(range(n))
        if 3 <= n <= 9:
            total, cycles = factor2_by_matching(weights(v))
            assert total == best_factor2(weights(v))[0] and sorted(i for c in cycles for i in c) == list(range(n))


def test_greatest_matching_equals_enumeration():
    r = random.Random(3)
    for _ in range(300):
        n = r.randint(2, 8)
        w = [[0] * n for _ in range(n)]
        for i in range(n):
            for j in range(i):
                w[i][j] = w[j][i] = r.choice([0, r.randint(1, 9)])

        def best(free):
            if len(free) < 2:
                return 0
            a, rest = free[0], free[1:]
            return max([best(rest)] + [w[a][b] + best(tuple(x for x in rest if x != b)) for b in rest])  # noqa: B023

        pairs = greatest_matching([[2 * x for x in row] for row in w])
        assert sum(w[i][j] for i, j in pairs) == best(tuple(range(n)))


def test_any_alphabet_factor_under_two_thirds():
    r = random.Random(8)
    for _ in range(60):
        v = [tuple(r.randint(0, 3) for _ in range(4)) for _ in range(r.randint(4, 8))]
        total, parts = best_factor12(weights(v), [None] * len(v))
        optimum = exact.exact_optimum(v, 2)[0]
        assert 3 * total <= 2 * optimum and hidden(v, parts) <= 2 * optimum


@pytest.mark.parametrize("n", range(3, 21))
@pytest.mark.parametrize("objective", ["kept", "charged"])
def test_cycle_cuts(n, objective):
    r = random.Random(n)
    w = [[r.randint(0, 9) for _ in range(n)] for _ in range(n)]
    order = list(range(n))
    cost, parts = cut_cycle(order, cut_price(w, objective))
    assert sorted(map(len, parts)) == sorted(cut_sizes(n)) and sorted(x for p in parts for x in p) == order
    price = cut_price(w, objective)
    if n > 5:  # no rotation and order of sizes is cheaper
        fours = cut_sizes(n).count(4)
        for start in range(n):
            turned = order[start:] + order[:start]
            for at in combinations(range(len(parts)), fours):
                i, total = 0, 0
                for x in range(len(parts)):
                    size = 4 if x in at else 3
                    total += price(turned[i : i + size])
                    i += size
                assert cost <= total


def test_published_counts():
    for name, want in {"triangle": (9, 18), "star4": (9, 24), "two triangles": (18, 54), "bow-tie": (18, 54), "K4": (18, 60), "K33": (27, 132)}.items():
        t = exact.triangle_thresholds(exact.GRAPHS[name])
        assert (t["binary_cost"], t["ternary_cost"]) == want
    assert [tuple(map(exact.limit_cost, exact.limit_instances(k))) for k in range(2, 6)] == [(4, 4), (18, 18), (64, 56), (200, 150)]
    ring = exact.tight_ring()
    assert (exact.exact_optimum(ring, 3)[0], exact.exact_optimum(ring, 2)[0], best_factor2(weights(ring))[0]) == (24, 8, 8)
    table = exact.block_table(exact.DIAMOND5)
    assert (len(table), len(table[0]), exact.exact_optimum(table, 3)[0]) == (5, 12, 60)
    assert len(exact.replicate(exact.GRAPHS["triangle"], 3)) == 9


def test_breaking_a_cluster_costs_nothing():
    r = random.Random(9)
    for _ in range(50):
        v = [tuple(r.randint(0, 2) for _ in range(4)) for _ in range(r.randint(4, 15))]
        for least in (2, 3):
            parts = break_cluster(list(range(len(v))), least)
            assert all(least <= len(p) <= 2 * least - 1 for p in parts) and hidden(v, parts) <= hidden(v, [list(range(len(v)))])


def test_exact_optimum_refuses_what_it_can_t_do():
    with pytest.raises(ValueError):
        exact.exact_optimum([(0,)], 2)
