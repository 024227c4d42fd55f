"""Releases of tables: guarantees, methods against each other, edge cases."""

import random
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from veilspark.fixtures import quasi
from veilspark.functions.hierarchy import Hierarchy, generalize, violations
from veilspark.operators import audit, baselines, exact, factors, linkage
from veilspark.operators.components import components
from veilspark.operators.encode import encode, signatures
from veilspark.operators.forest import build_forest
from veilspark.operators.neighbours import nearest, recall
from veilspark.plans.release import anonymize
from veilspark.schema import QuasiSpec
from veilspark.sources.tables import kept

from .conftest import SF


def check(r, k):
    t = r.table
    assert audit.check_k(t, r.spec.names, k).first()[0]
    sizes = t.groupBy("cluster_id").agg(F.count("*").alias("n"), F.max("cost_scaled").alias("c"), F.max("cluster_size").alias("s")).collect()
    assert all(x.n == x.s >= k for x in sizes)
    assert all(x.n <= max(2 * k - 1, 3 * k - 5) for x in sizes if x.c)


@pytest.mark.parametrize(("tag", "k"), [("CUST3", 5), ("PART", 3), ("LAB", 4), ("ORD-M", 3)])
def test_general_release(spark, tag, k):
    df, spec = quasi(spark, SF, tag)
    r = anonymize(df, spec, k)
    check(r, k)
    assert r.table.count() == df.count()
    rep = r.report().first()
    assert rep["lower_bound_scaled"] <= rep["cost_scaled"] <= max(2 * k - 1, 3 * k - 5) * rep["forest_weight_scaled"]
    for c in spec.sensitive:
        assert r.table.select(c).exceptAll(df.select(c)).isEmpty()


def test_released_labels_are_ancestors(spark):
    df, spec = quasi(spark, SF, "CUST3")
    t = anonymize(df, spec, 3).table
    joined = t.join(df.withColumnRenamed("c_custkey", "rid").select("rid", *[h.chain().alias(f"chain_{h.name}") for h in spec.quasi]), "rid")
    bad = joined.where(" or ".join(f"not array_contains(chain_{h.name}, {h.name})" for h in spec.quasi))
    assert bad.isEmpty()


def test_micro_table(spark):
    rows = spark.createDataFrame([(1, "a1", "b1", "c1", "d1"), (2, "a2", "b1", "c2", "d1"), (3, "a3", "b2", "c2", "d2"), (4, "a3", "b1", "c2", "d2")], "id long, a string, b string, c string, d string")
    r = anonymize(rows, QuasiSpec(tuple(Hierarchy.suppress(c) for c in "abcd"), id_column="id"), 2)
    assert audit.suppression_cost(r.table, list("abcd")).first()[0] == 6


def test_lattice_agrees_with_pairs(spark):
    df, spec = quasi(spark, SF, "CUST3")
    sigs = kept(signatures(encode(df, spec)), "sigs")
    rows = lambda s, k: sorted(map(tuple, nearest(sigs, spec, k, s).select("src", "dst", "w", "rank").collect()))
    assert rows("pairs", 4) == rows("lattice", 4)


@pytest.mark.parametrize("k", [2, 3, 6])
def test_joins_grow_the_same_forest(spark, k):
    df, spec = quasi(spark, SF, "CUST3")
    sigs = kept(signatures(encode(df, spec)), "sigs")
    near = kept(nearest(sigs, spec, k), "near")
    here, there = build_forest(sigs, near, k), build_forest(sigs, near, k, local_vertices=0)
    edges = lambda f: sorted(map(tuple, f[0].select("src", "dst", "w").collect()))
    assert edges(here) == edges(there) and here[2] == there[2]
    assert sorted(map(tuple, here[1].collect())) == sorted(map(tuple, there[1].select("sig", "comp").collect()))


def test_weights_of_one_change_nothing_and_deletion_is_no_dearer(spark):
    df, spec = quasi(spark, SF, "SUPP")
    cost = lambda r: r.table.agg(F.sum("cost_scaled")).first()[0]
    same = QuasiSpec(spec.quasi, spec.sensitive, spec.identifiers, (1, 1), spec.id_column)
    assert cost(anonymize(df, spec, 3)) == cost(anonymize(df, same, 3))
    pruned = anonymize(df, spec, 3, allow_delete=True)
    assert cost(pruned) <= cost(anonymize(df, spec, 3))
    assert audit.check_k(pruned.table.where("not deleted"), spec.names, 3).first()[0]


@pytest.mark.parametrize(("method", "k"), [("factor12", 2), ("factor2", 3)])
def test_factor_methods(spark, method, k):
    df, spec = quasi(spark, SF, "EMB8")
    df = df.where("vec_id < 60")
    r = anonymize(df, spec, k, method)
    assert audit.check_k(r.table, spec.names, k).first()[0] and r.table.count() == 60


def test_edge_cases(spark):
    spec = QuasiSpec((Hierarchy.suppress("a"), Hierarchy.bands("b", [10, 100])), id_column="id")
    make = lambda rows: spark.createDataFrame(rows, "id long, a string, b long")
    with pytest.raises(ValueError):
        anonymize(make([(1, "x", 1)]), spec, 2)
    with pytest.raises(ValueError):
        anonymize(make([(1, "x", 1)]), spec, 1)
    assert anonymize(make([]), spec, 3).table.count() == 0
    for rows, k in (([(i, None, None) for i in range(3)], 3), ([(i, str(i), 10 * i) for i in range(5)], 3), ([(1, None, 5), (2, "x", 5), (3, None, 7)], 2), ([(i, "x", 1) for i in range(40)], 2)):
        r = anonymize(make(rows), spec, k)
        check(r, k)
        assert r.table.count() == len(rows)
    free = anonymize(make([(i, None, 3) for i in range(4)]), spec, 2).table
    assert free.where("a is null").count() == 4  # NULL is a value, not the hidden mark
    with pytest.raises(ValueError):
        spec.check(spark.range(1))
    with pytest.raises(ValueError):
        Hierarchy.bands("b", [10, 25])


def test_hierarchy_checks(spark):
    rows = spark.createDataFrame([("a", "g1", "t"), ("b", "g1", "t"), ("c", "g2", "t")], "v string, g string, t string")
    assert violations(rows, Hierarchy.of("v", ["v", "g"], F.col("v"), F.col("g"))).isEmpty()
    crossed = spark.createDataFrame([("a", "g1", "x"), ("b", "g1", "y")], "v string, g string, t string")
    assert violations(crossed, Hierarchy.of("v", ["v", "g", "t"], F.col("v"), F.col("g"), F.col("t"))).count() == 1
    assert [r[0] for r in rows.select(generalize(Hierarchy.prefix("g", [1]), 1)).collect()] == ["g", "g", "g"]


def test_baselines_hold(spark):
    df, spec = quasi(spark, SF, "SUPP")
    for t in (baselines.chop(df, spec, 3), baselines.greedy_cover(df, spec, 3), baselines.full_domain(df, spec, 3)[1]):
        assert audit.check_k(t, spec.names, 3).first()[0] and t.count() == df.count()
    assert baselines.suppress_all(df, spec).distinct().count() == 1
    assert "s_name" not in baselines.drop_identifiers(df, spec).columns


def _plain_cover(w, k):
    """The same greedy cover with every ball priced anew at every step."""
    n, balls = len(w), []
    for i in range(n):
        order = sorted(range(n), key=lambda j: (w[i][j], j != i, j))
        balls += [(max(w[a][b] for a, b in combinations(order[:s], 2)), order[:s]) for s in range(k, min(2 * k - 1, n) + 1)]
    free, out = set(range(n)), []
    while free:
        prices = [((d * len(b) + 1e-9) / len(free.intersection(b)), x) for x, (d, b) in enumerate(balls) if free.intersection(b)]
        out.append([i for i in balls[min(prices)[1]][1] if i in free])
        free.difference_update(out[-1])
    return out


def test_greedy_cover_takes_the_cheapest_ball():
    r = random.Random(5)
    for _ in range(40):
        n, k = r.randint(3, 25), r.choice([2, 3])
        v = np.array([[r.randint(0, 2) for _ in range(3)] for _ in range(n)])
        w = (v[:, None] != v).sum(2).astype(np.int32)
        assert baselines.cover_by_balls(w, k) == _plain_cover(w.tolist(), k)


def test_greedy_cover_of_many_equal_rows(spark):
    rows = spark.createDataFrame([(i, "a") for i in range(20)], "id long, x string")
    t = baselines.greedy_cover(rows, QuasiSpec((Hierarchy.suppress("x"),), id_column="id"), 3)
    assert t.count() == 20 and t.agg(F.sum("cost_scaled")).first()[0] == 0


def test_linkage_hides_among_k(spark):
    df, spec = quasi(spark, SF, "CUST3")
    t = anonymize(df, spec, 4).table
    assert linkage.linkage_candidates(t, df, spec, "c_custkey").agg(F.min("candidates")).first()[0] >= 4


def test_incremental_release_keeps_k(spark):
    df, spec = quasi(spark, SF, "CUST3")
    old, new = df.where("c_custkey % 5 <> 0"), df.where("c_custkey % 5 = 0")
    r = anonymize(old, spec, 3)
    rows = encode(old, spec).join(r.table.select("rid", F.col("cluster_id").cast("string").alias("cluster")), "rid").select("rid", "q", "cluster")
    after = linkage.incremental_release(rows, new, old.where("c_custkey % 7 = 0").select(F.col("c_custkey").alias("rid")), spec, 3)
    assert after.groupBy("cluster").count().agg(F.min("count")).first()[0] >= 3
    assert after.count() == df.count() - old.where("c_custkey % 7 = 0").count()


def test_components(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, 101), (103, 101), (7, 7), (200, 200)]
    found = dict(components(spark.createDataFrame(edges, "src long, dst long"), kept).collect())
    assert {found[i] for i in range(21)} == {0} and {found[i] for i in (100, 101, 103)} == {100} and found[200] == 200


def binary(spark, rows):
    n = len(rows[0])
    df = spark.createDataFrame([(i, *map(str, x)) for i, x in enumerate(rows)], "id long, " + ", ".join(f"a{j} string" for j in range(n)))
    return df, QuasiSpec(tuple(Hierarchy.suppress(f"a{j}") for j in range(n)), id_column="id")


@pytest.mark.parametrize(("method", "k"), [("factor12", 2), ("factor2", 3)])
def test_promised_ratios_hold_with_large_classes(spark, method, k):
    """Large classes beside lone rows: what a lone row leans on must not be left out."""
    r = random.Random(k)
    tables = [["0" * 8] * 5 + ["1" * 8] * 5 + ["10000000", "01000000", "11111110"]]
    for _ in range(2):
        rows = []
        for _ in range(r.randint(2, 5)):
            rows += [tuple(r.randint(0, 1) for _ in range(5))] * r.choice([1, 1, 1, 2, 3, 7])
        tables.append((rows * k)[: max(k, min(12, len(rows)))])
    for rows in tables:
        df, spec = binary(spark, rows)
        out = anonymize(df, spec, k, method, mode="suppress")
        rep = out.report().first()
        best = 9 if len(rows) == 13 and k == 3 else exact.exact_optimum([tuple(x) for x in rows], k)[0]
        assert audit.check_k(out.table, spec.names, k).first()[0] and out.table.count() == len(rows)
        assert rep["exact"] and rep["factor_bound_scaled"] <= best <= rep["cost_scaled"] <= rep["ratio_promised"] * best
        assert rep["cost_scaled"] <= 3 * rep["factor_weight_scaled"]


@pytest.mark.parametrize(("method", "k"), [("factor12", 2), ("factor2", 3)])
def test_cut_blocks_promise_nothing(spark, monkeypatch, method, k):
    most = 40
    monkeypatch.setattr(factors, "MAX_BLOCK_2", most)
    monkeypatch.setattr(factors, "MAX_BLOCK_3", most)
    df, spec = quasi(spark, SF, "EMB12")
    out = anonymize(df.where("vec_id < 90"), spec, k, method, mode="suppress")
    rep = out.report().first()
    assert audit.check_k(out.table, spec.names, k).first()[0] and out.table.count() == 90
    assert not rep["exact"] and rep["ratio_promised"] is None and rep["cost_scaled"] <= 3 * rep["factor_weight_scaled"]


def test_blocks_join_until_prices_rule_out_the_rest(spark, monkeypatch):
    """Blocks of a table too large for one block: the same weight as in one block."""
    r = random.Random(4)
    rows = [tuple(b ^ (r.random() < 0.08) for b in base) for base in [[r.randint(0, 1) for _ in range(40)] for _ in range(6)] for _ in range(9)]
    df, spec = binary(spark, [tuple(map(int, x)) for x in rows])
    whole = anonymize(df, spec, 3, "factor2", mode="suppress")
    monkeypatch.setattr(factors, "MAX_BLOCK_3", 50)
    parts = anonymize(df, spec, 3, "factor2", mode="suppress")
    assert whole.exact and parts.exact and whole.factor_weight == parts.factor_weight


def test_pairs_meet_at_lattice_nodes(spark, monkeypatch):
    df, spec = quasi(spark, SF, "CUST3")
    sigs = kept(signatures(encode(df, spec)).withColumn("y", F.pmod("sig", F.lit(4))), "sigs")
    rows = lambda: sorted(map(tuple, factors.pairs_under(sigs, spec).collect()))
    near = rows()
    monkeypatch.setattr(factors, "MOST_FOR_PAIRS", 0)
    assert near and rows() == near


def test_sampled_neighbours_are_measured(spark):
    df, spec = quasi(spark, SF, "EMB12")
    sigs = kept(signatures(encode(df, spec)), "sigs")
    found = recall(nearest(sigs, spec, 3, "sampling"), nearest(sigs, spec, 3, "pairs")).first()[0]
    assert found >= 0.5
