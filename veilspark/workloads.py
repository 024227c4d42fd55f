"""Workload queries over the given tables, each with DuckDB SQL that computes or bounds the same result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import relational
from .fixtures import quasi
from .functions.hierarchy import NULL_LABEL, Hierarchy, generalize, violations
from .functions.vectors import hamming, median3, stars3
from .operators import audit, baselines, exact, factors, linkage
from .operators.encode import encode, signatures, weight
from .operators.forest import audit_forest
from .operators.neighbours import by_lattice, class_weights, hamming_bands, nearest, neighbour_bound
from .plans.release import Release, anonymize, tighten
from .schema import QuasiSpec
from .sources.tables import kept, load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def values(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def guarantees(r: Release, n_columns: list[str] | None = None) -> DataFrame:
    """One row: rows, and whether all have k-1 twins, the cost is above the lower bound and within what the method promises."""
    k = r.k
    good = audit.check_k(r.table, r.spec.names, k).first()
    rep = r.report().first()
    if r.method == "forest":  # every row is charged its tree's weight at most, and no edge is used twice
        within = rep["cost_scaled"] <= max(2 * k - 1, 3 * k - 5) * rep["forest_weight_scaled"]
    else:
        within = rep["cost_scaled"] <= 3 * r.factor_weight
    row = (rep["n"], bool(good["is_k_anonymous"]), bool(rep["cost_scaled"] >= rep["lower_bound_scaled"]), bool(within))
    return values(r.table.sparkSession, [row], "n long, k_anonymous boolean, above_bound boolean, within_promise boolean")


def _all_true(table: str, where: str = "true") -> str:
    return f"SELECT count(*) AS n, true AS k_anonymous, true AS above_bound, true AS within_promise FROM {table} WHERE {where}"


# SQL pieces for suppliers: labels of both attributes at both levels, and signatures
_SUPP = """s AS (SELECT s_suppkey AS id, s_nationkey AS n0, n_regionkey AS n1, CAST(floor(s_acctbal / 1000) AS BIGINT) * 1000 AS b0, CAST(floor(s_acctbal / 5000) AS BIGINT) * 5000 AS b1
  FROM supplier JOIN nation ON s_nationkey = n_nationkey), g AS (SELECT min(id) AS sig, count(*) AS c, n0, n1, b0, b1 FROM s GROUP BY n0, n1, b0, b1)"""
_W = "(CASE WHEN a.n0 <> b.n0 THEN 1 ELSE 0 END + CASE WHEN a.n1 <> b.n1 THEN 1 ELSE 0 END + CASE WHEN a.b0 <> b.b0 THEN 1 ELSE 0 END + CASE WHEN a.b1 <> b.b1 THEN 1 ELSE 0 END)"
_NEAR = f"near AS (SELECT src, dst, w, rank FROM (SELECT a.sig AS src, b.sig AS dst, CAST({_W} AS BIGINT) AS w, row_number() OVER (PARTITION BY a.sig ORDER BY {_W}, b.sig) AS rank FROM g a JOIN g b ON a.sig <> b.sig WHERE a.c < %d) WHERE rank <= %d)"


@query("SELECT * FROM (VALUES (1, '*', 'b1', '*', 'd1'), (2, '*', 'b1', '*', 'd1'), (3, 'a3', '*', 'c2', 'd2'), (4, 'a3', '*', 'c2', 'd2')) t(rid, a, b, c, d)")
def w01_intro_release(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = values(spark, [(1, "a1", "b1", "c1", "d1"), (2, "a2", "b1", "c2", "d1"), (3, "a3", "b2", "c2", "d2"), (4, "a3", "b1", "c2", "d2")], "id long, a string, b string, c string, d string")
    spec = QuasiSpec(tuple(Hierarchy.suppress(c) for c in "abcd"), id_column="id")
    return anonymize(rows, spec, 2).table.select(F.col("rid").cast("int").alias("rid"), "a", "b", "c", "d")


@query("SELECT p_type, CASE WHEN p_type IN ('LARGE','MEDIUM','SMALL') THEN 'size' ELSE 'make' END AS level1, '*' AS level2, count(*) AS n FROM part GROUP BY 1, 2, 3")
def w02_six_value_hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    kind = Hierarchy.from_pairs("p_type", {t: "size" for t in ("LARGE", "MEDIUM", "SMALL")} | {t: "make" for t in ("ECONOMY", "PROMO", "STANDARD")})
    rows = load(spark, sf_dir, "part")
    if not violations(rows, kind).isEmpty():
        raise ValueError("not a hierarchy")
    return rows.groupBy("p_type", generalize(kind, 1).alias("level1"), generalize(kind, 2).alias("level2")).agg(F.count("*").alias("n"))


@query("""SELECT tag, CAST(sum(c) AS BIGINT) AS n_rows, CAST(sum(CASE WHEN c = 1 THEN 1 ELSE 0 END) AS BIGINT) AS unique_rows, count(*) AS signatures FROM (
  SELECT 'CUST3' AS tag, count(*) AS c FROM customer GROUP BY c_nationkey, c_mktsegment, floor(c_acctbal / 1000)
  UNION ALL SELECT 'PART', count(*) FROM part GROUP BY p_brand, p_type, p_size
  UNION ALL SELECT 'EVT', count(*) FROM events GROUP BY user_id, event_type, CAST(ts AS DATE)) GROUP BY tag""")
def w03_uniqueness(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for tag in ("CUST3", "PART", "EVT"):
        df, spec = quasi(spark, sf_dir, tag)
        keyed = df.select(*[h.levels[0].alias(h.name) for h in spec.quasi])
        row = audit.uniqueness(keyed, spec.names).select(F.lit(tag).alias("tag"), "n_rows", "unique_rows", "signatures")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT size, count(*) AS classes FROM (SELECT count(*) AS size FROM lineitem GROUP BY l_returnflag, l_linestatus, l_quantity, l_discount, l_tax) GROUP BY size")
def w04_class_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return audit.class_histogram(load(spark, sf_dir, "lineitem"), ["l_returnflag", "l_linestatus", "l_quantity", "l_discount", "l_tax"])


_CLASSES = {"CUST2": ("customer", "c_nationkey, c_mktsegment"), "ORD-M": ("orders", "o_orderstatus, o_orderpriority, date_trunc('month', o_orderdate)"), "LAB": ("labels", "quality, toxic")}


@query(
    " UNION ALL ".join(
        f"SELECT '{tag}' AS tag, {k} AS k, min(c) >= {k} AS is_k_anonymous, min(c) AS min_class, CAST(coalesce(sum(CASE WHEN c < {k} THEN c END), 0) AS BIGINT) AS violating_rows FROM (SELECT count(*) AS c FROM {t} GROUP BY {cols})" for tag, (t, cols) in _CLASSES.items() for k in (2, 5, 10)
    )
)
def w05_check_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for tag in _CLASSES:
        df, spec = quasi(spark, sf_dir, tag)
        keyed = df.select(*[h.levels[0].alias(h.name) for h in spec.quasi])
        for k in (2, 5, 10):
            row = audit.check_k(keyed, spec.names, k).select(F.lit(tag).alias("tag"), F.lit(k).alias("k"), "is_k_anonymous", "min_class", "violating_rows")
            out = row if out is None else out.unionByName(row)
    return out


def _pairs_sql(balance: int) -> str:
    """Weights of all pairs of classes by their smallest ids, and each row (dst) with its class (src) at weight 0."""
    d = lambda x: f"CASE WHEN a.{x} IS DISTINCT FROM b.{x} THEN 1 ELSE 0 END"
    same = " AND ".join(f"s.{x} IS NOT DISTINCT FROM g.{x}" for x in ("n0", "n1", "b0", "b1"))
    return f"""WITH {_SUPP} SELECT a.sig AS src, b.sig AS dst, CAST({d("n0")} + {d("n1")} + {balance} * ({d("b0")} + {d("b1")}) AS BIGINT) AS w FROM g a JOIN g b ON a.sig < b.sig
UNION ALL SELECT g.sig, s.id, CAST(0 AS BIGINT) FROM s JOIN g ON {same}"""


def _supplier_pairs(spark: SparkSession, sf_dir: str, weights: tuple[int, ...] | None) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    return class_weights(encode(df, spec), QuasiSpec(spec.quasi, weights=weights, id_column=spec.id_column))


@query(_pairs_sql(1))
def w06_pair_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _supplier_pairs(spark, sf_dir, None)


@query(_pairs_sql(2))
def w07_weighted_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _supplier_pairs(spark, sf_dir, (1, 2))


def _sign_bits(start: int, bits: int) -> Column:
    """The signs of `bits` components from `start` on as one integer; a component that is null or not there counts as not positive."""
    each = F.transform(F.slice("embedding", start + 1, bits), lambda x, i: F.when(x > 0, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long")))
    return F.coalesce(F.aggregate(each, F.lit(0).cast("long"), lambda s, x: s + x), F.lit(0).cast("long"))


def _packed(spark: SparkSession, sf_dir: str, bits: int) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), _sign_bits(0, bits).alias("w"))


@query("""WITH v AS (SELECT vec_id, list_sum(list_transform(range(1, 33), lambda i: CASE WHEN embedding[i] > 0 THEN CAST(1 AS BIGINT) << CAST(i - 1 AS INT) ELSE 0 END)) AS x,
  list_sum(list_transform(range(1, 33), lambda i: CASE WHEN embedding[i + 32] > 0 THEN CAST(1 AS BIGINT) << CAST(i - 1 AS INT) ELSE 0 END)) AS y FROM embeddings)
SELECT a.vec_id AS a, b.vec_id AS b, CAST(bit_count(xor(CAST(a.x AS BIGINT), CAST(b.x AS BIGINT))) + bit_count(xor(CAST(a.y AS BIGINT), CAST(b.y AS BIGINT))) AS INT) AS d FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0""")
def w08_hamming(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A search: the distances of each row whose id is divisible by 50 (a) to every other row (b)."""
    rows = load(spark, sf_dir, "embeddings").select("vec_id", *[_sign_bits(32 * h, 32).alias(f"w{h}") for h in (0, 1)])
    rows = kept(rows, "signs")
    b, a = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions"))).alias("b"), F.broadcast(rows.where("vec_id % 50 = 0")).alias("a")  # 24 bytes a query
    d = hamming(F.col("a.w0"), F.col("b.w0")) + hamming(F.col("a.w1"), F.col("b.w1"))
    return b.join(a, F.col("a.vec_id") != F.col("b.vec_id")).select(F.col("a.vec_id").alias("a"), F.col("b.vec_id").alias("b"), d.cast("int").alias("d"))


@query("""WITH v AS (SELECT vec_id, list_sum(list_transform(range(1, 13), lambda i: CASE WHEN embedding[i] > 0 THEN CAST(1 AS BIGINT) << CAST(i - 1 AS INT) ELSE 0 END)) AS w FROM embeddings)
SELECT a.vec_id AS a, b.vec_id AS b, CAST(bit_count(xor(CAST(a.w AS BIGINT), CAST(b.w AS BIGINT))) AS INT) AS d FROM v a JOIN v b ON a.vec_id < b.vec_id WHERE bit_count(xor(CAST(a.w AS BIGINT), CAST(b.w AS BIGINT))) <= 2""")
def w08b_hamming_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hamming_bands(_packed(spark, sf_dir, 12), 12, 2)


def _tag_sql(tag: str) -> str:
    """Signatures g (sig, c, labels x0, x1, ...) of a table, and the weight of two of them, for SUPP, CUST3 and PART."""
    source, labels = _LABELS[tag]
    names = [f"x{i}" for i in range(len(labels))]
    return f"s AS (SELECT {source[0]} AS id, {', '.join(f'{e} AS {n}' for (e, _), n in zip(labels, names, strict=True))} FROM {source[1]}), g AS (SELECT min(id) AS sig, count(*) AS c, {', '.join(names)} FROM s GROUP BY {', '.join(names)})"


def _tag_weight(tag: str) -> str:
    return "(" + " + ".join(f"CASE WHEN a.x{i} <> b.x{i} THEN {step} ELSE 0 END" for i, (_, step) in enumerate(_LABELS[tag][1])) + ")"


def _band_sql(column: str, width: int) -> str:
    return f"CAST(floor({column} / {width}) AS BIGINT)"


#: For each tag its id and table, and the labels of all levels with the scaled cost of each.
_LABELS = {
    "SUPP": (("s_suppkey", "supplier JOIN nation ON s_nationkey = n_nationkey"), [("s_nationkey", 1), ("n_regionkey", 1), (_band_sql("s_acctbal", 1000), 1), (_band_sql("s_acctbal", 5000), 1)]),
    "CUST3": (("c_custkey", "customer JOIN nation ON c_nationkey = n_nationkey"), [("c_nationkey", 1), ("n_regionkey", 1), ("c_mktsegment", 2), (_band_sql("c_acctbal", 1000), 1), (_band_sql("c_acctbal", 5000), 1)]),
    "PART": (("p_partkey", "part"), [("p_brand", 6), ("p_type", 3), ("p_type IN ('LARGE','MEDIUM','SMALL')", 3), ("p_size", 2), (_band_sql("p_size", 5), 2), (_band_sql("p_size", 25), 2)]),
}


def _near_sql(tag: str, k: int) -> str:
    w = _tag_weight(tag)
    return f"near AS (SELECT src, dst, w, rank FROM (SELECT a.sig AS src, b.sig AS dst, CAST({w} AS BIGINT) AS w, row_number() OVER (PARTITION BY a.sig ORDER BY {w}, b.sig) AS rank FROM g a JOIN g b ON a.sig <> b.sig WHERE a.c < {k}) WHERE rank <= {k - 1})"


def _supplier_near(spark: SparkSession, sf_dir: str, k: int, strategy: str = "lattice") -> tuple[DataFrame, DataFrame, QuasiSpec]:
    df, spec = quasi(spark, sf_dir, "SUPP")
    sigs = kept(signatures(encode(df, spec)), "sigs")
    return sigs, nearest(sigs, spec, k, strategy), spec


@query(f"WITH {_SUPP}, {_NEAR % (5, 4)} SELECT src, dst, w, CAST(rank AS INT) AS rank FROM near")
def w09_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _supplier_near(spark, sf_dir, 5)[1]


@query(f"WITH {_SUPP}, {_NEAR % (5, 4)} SELECT src, dst, w, CAST(rank AS INT) AS rank FROM near")
def w09b_knn_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _supplier_near(spark, sf_dir, 5, "pairs")[1]


@query(f"WITH {_SUPP}, {_NEAR % (5, 4)} SELECT src, dst, w, CAST(rank AS INT) AS rank FROM near")
def w09c_knn_waves(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    return by_lattice(kept(signatures(encode(df, spec)), "sigs"), spec, 5, waves=3)


@query(" UNION ALL ".join(f"SELECT '{t}' AS tag, * FROM (WITH {_tag_sql(t)}, {_near_sql(t, 4)} SELECT src, dst, w, CAST(rank AS INT) AS rank FROM near)" for t in ("CUST3", "PART")))
def w09d_knn_large(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for tag in ("CUST3", "PART"):
        df, spec = quasi(spark, sf_dir, tag)
        near = by_lattice(kept(signatures(encode(df, spec)), "sigs"), spec, 4).select(F.lit(tag).alias("tag"), "src", "dst", "w", "rank")
        out = near if out is None else out.unionByName(near)
    return out


def _bound_sql(tag: str) -> str:
    w = _tag_weight(tag)
    # rows at distance 0 are those of a vector itself; a row's (k-1)-th other row is where the counts reach k
    return f"""WITH {_tag_sql(tag)}, d AS (SELECT a.sig, a.c, {w} AS w, CAST(sum(b.c) OVER (PARTITION BY a.sig ORDER BY {w}) AS BIGINT) AS reached FROM g a JOIN g b ON true),
  m AS (SELECT k, sig, c, min(w) AS w FROM d JOIN (VALUES (2), (3), (5)) t(k) ON reached >= k GROUP BY k, sig, c) SELECT '{tag}' AS tag, k, CAST(sum(c * w) AS BIGINT) AS lower_bound FROM m GROUP BY k"""


@query(" UNION ALL ".join(f"SELECT * FROM ({_bound_sql(t)})" for t in ("SUPP", "CUST3", "PART")))
def w10_lower_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for tag in ("SUPP", "CUST3", "PART"):
        df, spec = quasi(spark, sf_dir, tag)
        sigs = kept(signatures(encode(df, spec)), "sigs")
        for k in (2, 3, 5):
            row = neighbour_bound(sigs, nearest(sigs, spec, k), k).select(F.lit(tag).alias("tag"), F.lit(k).alias("k"), "lower_bound")
            out = row if out is None else out.unionByName(row)
    return out


@query(f"""WITH {_SUPP}, {_NEAR % (2, 1)}
SELECT src, dst, w FROM near e WHERE NOT EXISTS (SELECT 1 FROM near f WHERE f.src = e.dst AND f.dst = e.src AND e.src < f.src)""")
def w11_forest_k2(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    return anonymize(df, spec, 2).edges


@query(f"""WITH {_SUPP} SELECT true AS acyclic, true AS one_out, true AS large, true AS under_optimum_bound, true AS same_by_joins""")
def w12_forest_k4(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .operators.forest import build_forest

    df, spec = quasi(spark, sf_dir, "SUPP")
    r = anonymize(df, spec, 4)
    row = audit_forest(r.signatures, r.edges, r.verts, 4).first()
    edges, _, _ = build_forest(r.signatures, r.near, 4, local_vertices=0)
    same = sorted(map(tuple, edges.select("src", "dst", "w").collect())) == sorted(map(tuple, r.edges.select("src", "dst", "w").collect()))
    cost = r.report().first()["cost_scaled"]
    return values(spark, [(row["acyclic"], row["one_out"], row["large"], row["forest_weight"] <= cost, same)], "acyclic boolean, one_out boolean, large boolean, under_optimum_bound boolean, same_by_joins boolean")


@query("SELECT count(*) AS n, true AS acyclic, true AS one_out, true AS large, true AS cost_within_bound FROM customer")
def w13_forest_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "CUST3")
    r = anonymize(df, spec, 5)
    a = audit_forest(r.signatures, r.edges, r.verts, 5).first()
    bound = audit.forest_cost_bound(r.edges, r.verts, r.signatures).first()[0]
    rep = r.report().first()
    return values(spark, [(rep["n"], a["acyclic"], a["one_out"], a["large"], rep["cost_scaled"] <= bound)], "n long, acyclic boolean, one_out boolean, large boolean, cost_within_bound boolean")


@query("SELECT tag, k, n, CAST(0 AS BIGINT) AS too_small, CAST(0 AS BIGINT) AS too_large FROM (VALUES (2), (4), (5), (7)) t(k), (SELECT 'SUPP' AS tag, count(*) AS n FROM supplier UNION ALL SELECT 'CUST3', count(*) FROM customer)")
def w14_decompose_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for tag in ("SUPP", "CUST3"):
        df, spec = quasi(spark, sf_dir, tag)
        df = kept(df, "sizes")
        for k in (2, 4, 5, 7):
            t = anonymize(df, spec, k).table
            large = (F.col("cost_scaled") > 0) & (F.col("cluster_size") > max(2 * k - 1, 3 * k - 5))
            row = t.agg(F.count("*").alias("n"), F.count_if(F.col("cluster_size") < k).alias("too_small"), F.count_if(large).alias("too_large")).select(F.lit(tag).alias("tag"), F.lit(k).alias("k"), "n", "too_small", "too_large")
            out = row if out is None else out.unionByName(row)
    return out


def released_values(r: Release) -> DataFrame:
    """One row of values that SQL can say for a release of any method: rows, labels that are no ancestors, violations of k.

    Costs are held against the bounds, and the levels against the labels: a release that hides more than its clusters need, or
    whose cost is not what its levels say, has other values than zeros.
    """
    spec, k, t = r.spec, r.k, kept(r.table, "released")
    rows = encode_again(r)
    both = t.join(rows, "rid")
    wrong = F.lit(0)
    for j, h in enumerate(spec.quasi):
        label = F.get(F.col("q")[j], F.get("levels", F.lit(j)))
        wrong = wrong + (~F.col(h.name).eqNullSafe(F.when(label == NULL_LABEL, F.lit(None)).otherwise(label))).cast("int")
    need = [F.size(F.filter(F.array(*[F.count_distinct(F.col("q")[j][v]) > 1 for v in range(h.height)]), lambda x: x)) for j, h in enumerate(spec.quasi)]
    per = both.groupBy("cluster_id").agg(F.count("*").alias("n"), F.first("levels").alias("levels"), F.array(*need).alias("need"), F.count_distinct("levels").alias("patterns"))
    loose = per.agg(F.sum(F.when((F.col("n") < k) | (F.col("patterns") > 1), 1).otherwise(0)).cast("long").alias("bad_clusters"), F.sum(F.when(F.col("levels") != F.col("need"), 1).otherwise(0)).cast("long").alias("hides_too_much"))
    rep = r.report()
    most = max(2 * k - 1, 3 * k - 5) * F.col("forest_weight_scaled") if r.method == "forest" else 3 * F.col("factor_weight_scaled")
    low = F.greatest("lower_bound_scaled", F.lit(0)) if r.method == "forest" else F.greatest("lower_bound_scaled", F.coalesce("factor_bound_scaled", F.lit(0)))
    promise = rep.select("n", F.greatest(low - F.col("cost_scaled"), F.lit(0)).cast("long").alias("under_bound"), F.greatest(F.col("cost_scaled") - most, F.lit(0)).cast("long").alias("over_promise"))
    return promise.crossJoin(both.agg(F.sum(wrong).cast("long").alias("wrong_labels"))).crossJoin(loose)  # one row each


def encode_again(r: Release) -> DataFrame:
    """rid and label chains of the rows that were released."""
    return r.rows.select("rid", "q")


def _released(tag: str, k: int, table: str, mode: str = "generalize", method: str = "forest", name: str = "", bound: str | None = None) -> None:
    """A query of a release's values; with `bound`, SQL for its lower bound, too."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = quasi(spark, sf_dir, tag)
        r = anonymize(df, spec, k, method, mode)
        out = released_values(r)
        return out.crossJoin(r.report().select(F.col("lower_bound_scaled").alias("lower_bound"))) if bound else out

    run.__name__ = name
    extra = f", ({bound}) AS lower_bound" if bound else ""
    query(f"SELECT count(*) AS n, CAST(0 AS BIGINT) AS under_bound, CAST(0 AS BIGINT) AS over_promise, CAST(0 AS BIGINT) AS wrong_labels, CAST(0 AS BIGINT) AS bad_clusters, CAST(0 AS BIGINT) AS hides_too_much{extra} FROM {table}")(run)


def _one_bound(tag: str, k: int) -> str:
    return f"SELECT lower_bound FROM ({_bound_sql(tag)}) WHERE k = {k}"


def _signs_bound(bits: int, k: int) -> str:
    """The lower bound of sign vectors: distances of all pairs of rows."""
    w = " + ".join(f"CASE WHEN (a.embedding[{i + 1}] > 0) <> (b.embedding[{i + 1}] > 0) THEN 1 ELSE 0 END" for i in range(bits))
    return f"SELECT CAST(sum(w) AS BIGINT) FROM (SELECT {w} AS w, row_number() OVER (PARTITION BY a.vec_id ORDER BY {w}) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r = {k - 1}"


_released("CUST3", 5, "customer", name="w15_release_customers", bound=_one_bound("CUST3", 5))
_released("PART", 5, "part", name="w15_release_parts", bound=_one_bound("PART", 5))
_released("ORD-D", 5, "orders", name="w15_release_orders")
_released("LINE", 3, "lineitem", mode="suppress", name="w17_suppress_mode")
_released("DOC", 5, "documents", name="w39_docs")
_released("PAGE", 5, "pages", name="w40_pages")
_released("CONV", 5, "conversations", name="w41_conversations")
_released("EMB8", 2, "embeddings", mode="suppress", method="factor12", name="w20_factor12_full", bound=_signs_bound(8, 2))
_released("EMB8", 3, "embeddings", mode="suppress", method="factor2", name="w22_factor2_full", bound=_signs_bound(8, 3))
_released("EMB12", 2, "embeddings", mode="suppress", method="factor12", name="w20b_factor12_wide", bound=_signs_bound(12, 2))


@query("SELECT c_custkey AS rid, CAST(c_nationkey AS VARCHAR) AS c_nationkey, c_mktsegment, c_acctbal AS balance, CAST(0 AS BIGINT) AS cost_scaled FROM customer")
def w16_release_zero(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every class has at least 5 rows at this scale: nothing is hidden, sensitive values are as they were."""
    df, spec = quasi(spark, sf_dir, "CUST2")
    return anonymize(df, spec, 5).table.select("rid", "c_nationkey", "c_mktsegment", "balance", "cost_scaled")


@query("SELECT count(*) AS n, true AS k_anonymous, true AS no_dearer FROM supplier")
def w18_delete_mode(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    df = kept(df, "supp")
    plain, pruned = anonymize(df, spec, 5), anonymize(df, spec, 5, allow_delete=True)
    good = audit.check_k(pruned.table.where("not deleted"), spec.names, 5).first()[0]
    cost = lambda r: r.table.agg(F.sum("cost_scaled")).first()[0]
    return values(spark, [(pruned.table.count(), good, cost(pruned) <= cost(plain))], "n long, k_anonymous boolean, no_dearer boolean")


def _small_vectors(spark: SparkSession, sf_dir: str, tag: str, n: int) -> list[tuple]:
    df, spec = quasi(spark, sf_dir, tag)
    rows = encode(df, spec).orderBy("rid").limit(n).select(F.transform("q", lambda c: c[0]).alias("v")).collect()
    return [tuple(r.v) for r in rows]


def _exact_sql(source: str, n_attrs: int, k: int, label: str) -> str:
    """Least cost of clusters of k to 2k-1 rows by a recursion over subsets, lowest free row first."""
    cost = " + ".join(f"CASE WHEN count(DISTINCT v{j}) > 1 THEN 1 ELSE 0 END" for j in range(n_attrs))
    return f"""WITH RECURSIVE x AS ({source}), m AS (SELECT range AS mask FROM range(1, 1 << (SELECT CAST(count(*) AS INT) FROM x)) WHERE bit_count(CAST(range AS BIGINT)) BETWEEN {k} AND {2 * k - 1}),
c AS (SELECT mask, count(*) * ({cost}) AS cost FROM m JOIN x ON (mask >> CAST(x.i AS INT)) & 1 = 1 GROUP BY mask),
dp AS (SELECT CAST(0 AS BIGINT) AS done, CAST(0 AS BIGINT) AS cost UNION
  SELECT done, min(cost) FROM (SELECT dp.done | c.mask AS done, dp.cost + c.cost AS cost FROM dp JOIN c ON (dp.done & c.mask) = 0
    AND (c.mask & ((~ dp.done) & (dp.done + 1))) <> 0) GROUP BY done)
SELECT '{label}' AS instance, {k} AS k, CAST(min(cost) AS BIGINT) AS optimum FROM dp WHERE done = (1 << (SELECT CAST(count(*) AS INT) FROM x)) - 1"""


_X_SUPP = "SELECT row_number() OVER (ORDER BY s_suppkey) - 1 AS i, s_nationkey AS v0, floor(s_acctbal / 1000) AS v1 FROM (SELECT * FROM supplier ORDER BY s_suppkey LIMIT 10)"
_X_EMB = "SELECT row_number() OVER (ORDER BY vec_id) - 1 AS i, " + ", ".join(f"embedding[{j + 1}] > 0 AS v{j}" for j in range(8)) + " FROM (SELECT * FROM embeddings ORDER BY vec_id LIMIT 10)"


@query(" UNION ALL ".join(f"SELECT * FROM ({_exact_sql(src, m, k, label)})" for label, src, m in (("suppliers", _X_SUPP, 2), ("embeddings", _X_EMB, 8)) for k in (2, 3)))
def w24_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = [(label, k, exact.exact_optimum(_small_vectors(spark, sf_dir, tag, 10), k)[0]) for label, tag in (("suppliers", "SUPP"), ("embeddings", "EMB8")) for k in (2, 3)]
    return values(spark, found, "instance string, k int, optimum long")


def _weights(vectors: list[tuple]) -> list[list[int]]:
    return [[sum(x != y for x, y in zip(a, b, strict=True)) for b in vectors] for a in vectors]


@query("SELECT true AS factor_under_half, true AS release_under_three_factors, true AS within_ratio")
def w19_factor12_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _small_vectors(spark, sf_dir, "EMB8", 10)
    w = _weights(v)
    total, parts = factors.best_factor12(w, [None] * len(v))
    cost = sum(len(p) * sum(len({v[i][j] for i in p}) > 1 for j in range(8)) for p in parts)
    opt = exact.exact_optimum(v, 2)[0]
    return values(spark, [(2 * total <= opt, cost <= 3 * total, cost <= 1.5 * opt)], "factor_under_half boolean, release_under_three_factors boolean, within_ratio boolean")


@query("SELECT true AS factor_under_two_thirds, true AS release_under_three_factors, true AS within_ratio")
def w21_factor2_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _small_vectors(spark, sf_dir, "EMB8", 9)
    w = _weights(v)
    total, cycles = factors.best_factor2(w)
    parts = [p for c in cycles for p in factors.cut_cycle(c, factors.cut_price(w, "kept"))[1]]
    cost = sum(len(p) * sum(len({v[i][j] for i in p}) > 1 for j in range(8)) for p in parts)
    opt = exact.exact_optimum(v, 3)[0]
    return values(spark, [(3 * total <= 2 * opt, cost <= 3 * total, cost <= 2 * opt)], "factor_under_two_thirds boolean, release_under_three_factors boolean, within_ratio boolean")


@query("""SELECT CAST(n AS INT) AS length, customers, CAST(CASE WHEN n <= 5 THEN 1 ELSE n // 3 - n % 3 + n % 3 END AS INT) AS clusters, CAST(CASE WHEN n <= 5 THEN 0 ELSE n % 3 END AS INT) AS fours,
 CAST(CASE WHEN n <= 5 THEN n * (n - 1) WHEN n % 3 = 0 THEN 6 WHEN n % 3 = 1 THEN 6 * (n // 3 - 1) + 12 ELSE 6 * (n // 3 - 2) + 24 END AS INT) AS charge
 FROM (SELECT n, count(*) AS customers FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey) GROUP BY n) WHERE n >= 3""")
def w23_cycle_cuts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cycles through all orders of a customer, by their length: how they are cut, and what an edge is charged."""
    rows = []
    for n, customers in audit.class_histogram(load(spark, sf_dir, "orders"), ["o_custkey"]).where("size >= 3").collect():
        sizes = factors.cut_sizes(n)
        rows.append((n, customers, len(sizes), sizes.count(4) if n > 5 else 0, audit.cyclic_cut_uses(n)["charge"]))
    return values(spark, rows, "length int, customers long, clusters int, fours int, charge int")


@query("SELECT * FROM (VALUES ('forest', 2, true), ('forest', 3, true), ('forest', 5, true), ('factor12', 2, true), ('factor2', 3, true)) t(method, k, kept_promise)")
def w25_ratio_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "EMB8")
    df = kept(df.where("vec_id < 9"), "emb")
    rows = []
    for method, k in (("forest", 2), ("forest", 3), ("forest", 5), ("factor12", 2), ("factor2", 3)):
        cost = anonymize(df, spec, k, method).report().first()["cost_scaled"]
        opt = exact.exact_optimum(_small_vectors(spark, sf_dir, "EMB8", 9), k)[0]
        rows.append((method, k, opt <= cost <= audit.ratio_bound(k, method, 2) * opt))
    return values(spark, rows, "method string, k int, kept_promise boolean")


#: The graph of event types and the hours at which they occur; its edges ranked, its vertices placed in order.
_HOURS_SQL = """e AS (SELECT row_number() OVER (ORDER BY a, b) AS edge_rank, a, b FROM (SELECT DISTINCT 'type ' || event_type AS a, 'hour ' || lpad(CAST(hour(ts) AS VARCHAR), 2, '0') AS b FROM events WHERE event_type IS NOT NULL AND ts IS NOT NULL)),
v AS (SELECT vertex, row_number() OVER (ORDER BY vertex) AS place FROM (SELECT a AS vertex FROM e UNION SELECT b FROM e))"""


def _hours_graph(spark: SparkSession, sf_dir: str) -> list[tuple[str, str]]:
    rows = load(spark, sf_dir, "events").where("event_type is not null and ts is not null")
    ends = rows.select(F.concat(F.lit("type "), "event_type").alias("a"), F.format_string("hour %02d", F.hour("ts")).alias("b")).distinct()
    return sorted((r.a, r.b) for r in ends.collect())


@query(f"WITH {_HOURS_SQL} SELECT CAST(edge_rank AS INT) AS edge_rank, vertex, CASE WHEN vertex IN (a, b) THEN 1 ELSE 0 END AS value FROM e, v")
def w26_reduction_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = _hours_graph(spark, sf_dir)
    vertices = sorted({v for e in edges for v in e})
    cells = [(r, v, x) for r, row in enumerate(exact.incidence_table(edges), 1) for v, x in zip(vertices, row, strict=True)]
    return values(spark, cells, "edge_rank int, vertex string, value int")


@query(f"""WITH {_HOURS_SQL}, k AS (SELECT unnest(range(0, t)) AS blk, t, n FROM (SELECT CAST(ceil(log2((SELECT count(*) FROM e) + 1)) AS BIGINT) AS t, (SELECT count(*) FROM v) AS n))
SELECT CAST(edge_rank AS INT) AS edge_rank, CAST(n * blk + place AS INT) AS place, CASE WHEN vertex = (CASE WHEN (edge_rank >> (t - 1 - blk)) & 1 = 1 THEN b ELSE a END) THEN 1 WHEN vertex IN (a, b) THEN 2 ELSE 0 END AS value FROM e, v, k""")
def w27_reduction_ternary(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = [(r, p + 1, x) for r, row in enumerate(exact.block_table(_hours_graph(spark, sf_dir)), 1) for p, x in enumerate(row)]
    return values(spark, cells, "edge_rank int, place int, value int")


@query("""WITH RECURSIVE s AS (SELECT user_id AS u, CAST(ts AS DATE) AS d, event_type AS y, lead(event_type) OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS z FROM events),
p AS (SELECT DISTINCT u, d, least(y, z) AS a, greatest(y, z) AS b FROM s WHERE y <> z AND u IS NOT NULL AND d IS NOT NULL),
gr AS (SELECT u, d, string_agg(a || '-' || b, ' ' ORDER BY a, b) AS graph, count(*) AS n FROM p GROUP BY u, d HAVING count(*) % 3 = 0),
g AS (SELECT graph, n, count(*) AS days FROM gr GROUP BY graph, n),
x AS (SELECT graph, n, row_number() OVER (PARTITION BY graph ORDER BY a, b) AS rank, a, b FROM (SELECT DISTINCT graph, n, a, b FROM gr JOIN p USING (u, d))),
m AS (SELECT * FROM (SELECT graph, n, unnest(range(1, CAST(1 << CAST(n AS INT) AS BIGINT))) AS mask FROM g) WHERE bit_count(mask) BETWEEN 3 AND 5),
r AS (SELECT graph, n, mask, CAST(bit_count(mask) AS BIGINT) AS c, rank, unnest([a, b]) AS v, unnest([0, 1]) AS side FROM m JOIN x USING (graph, n) WHERE (mask >> CAST(rank - 1 AS INT)) & 1 = 1),
k AS (SELECT graph, mask, c, v, bit, count(*) AS deg, sum(CASE WHEN (rank >> bit) & 1 = side THEN 1 ELSE 0 END) AS ones FROM (SELECT *, unnest(range(0, CAST(ceil(log2(n + 1)) AS BIGINT))) AS bit FROM r) GROUP BY graph, mask, c, v, bit),
c AS (SELECT graph, mask, CAST(c * sum(CASE WHEN bit = 0 AND deg < c THEN 1 ELSE 0 END) AS BIGINT) AS two, CAST(c * sum(CASE WHEN deg < c OR ones BETWEEN 1 AND deg - 1 THEN 1 ELSE 0 END) AS BIGINT) AS three FROM k GROUP BY graph, mask, c),
dp AS (SELECT graph, CAST(0 AS BIGINT) AS done, CAST(0 AS BIGINT) AS two, CAST(0 AS BIGINT) AS three FROM g UNION
  SELECT graph, done, min(two), min(three) FROM (SELECT dp.graph, dp.done | c.mask AS done, dp.two + c.two AS two, dp.three + c.three AS three FROM dp JOIN c ON dp.graph = c.graph AND (dp.done & c.mask) = 0
    AND (c.mask & ((~ dp.done) & (dp.done + 1))) <> 0) GROUP BY graph, done)
SELECT g.graph, days, CAST(n AS INT) AS edges, CAST(min(two) AS INT) AS binary_cost, CAST(min(three) AS INT) AS ternary_cost, min(three) <= 3 * n * CAST(ceil(log2(n + 1)) AS BIGINT) AS triangles
FROM g JOIN dp ON g.graph = dp.graph AND done = (1 << CAST(n AS INT)) - 1 GROUP BY g.graph, days, n""")
def w28_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Graphs of event types that follow each other for a user on a day, those of 3m edges: both tables' optima for k = 3."""
    at = Window.partitionBy("user_id", "d").orderBy("ts", "event_id")
    steps = load(spark, sf_dir, "events").withColumn("d", F.to_date("ts")).withColumn("z", F.lead("event_type").over(at))
    steps = steps.where("event_type <> z and user_id is not null and d is not null")
    edge = F.struct(F.least("event_type", "z").alias("a"), F.greatest("event_type", "z").alias("b"))
    graphs = steps.groupBy("user_id", "d").agg(F.array_sort(F.collect_set(edge)).alias("edges")).where("size(edges) % 3 = 0")
    rows = []
    for r in graphs.groupBy("edges").agg(F.count("*").alias("days")).collect():  # few: subsets of the pairs of event types
        edges = [(e.a, e.b) for e in r.edges]
        t = exact.triangle_thresholds(edges)
        rows.append((" ".join(f"{a}-{b}" for a, b in edges), r.days, len(edges), t["binary_cost"], t["ternary_cost"], t["ternary_cost"] <= t["ternary_bound"]))
    return values(spark, rows, "graph string, days long, edges int, binary_cost int, ternary_cost int, triangles boolean")


@query("""SELECT CAST(k AS INT) AS k, orders, CAST(k * k * (1 << (k - 2)) AS INT) AS blocks_cost, CAST(k * (4 * (1 << (k - 2)) - 2) AS INT) AS halves_cost, CAST(1 << (k - 1) AS INT) AS distance
FROM (SELECT k, count(*) AS orders FROM (SELECT max(l_linenumber) AS k FROM lineitem GROUP BY l_orderkey) WHERE k >= 2 GROUP BY k)""")
def w29_limit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two families of k vectors, for each k that is the number of an order's last line."""
    rows = []
    last = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.max("l_linenumber").alias("k")).where("k >= 2")
    for k, orders in last.groupBy("k").agg(F.count("*").alias("orders")).collect():
        a, b = exact.limit_instances(k)
        d = {x for v in (a, b) for r in _weights([tuple(p) for p in v]) for x in r if x}
        rows.append((k, orders, exact.limit_cost(a), exact.limit_cost(b), d.pop() if len(d) == 1 else -1))
    return values(spark, rows, "k int, orders long, blocks_cost int, halves_cost int, distance int")


@query("""WITH w AS (SELECT blk, list_transform(range(1, 5), lambda i: CASE WHEN embedding[4 * blk + i] > 0 THEN 1 ELSE 0 END) AS w FROM embeddings, (SELECT unnest(range(0, 16)) AS blk))
SELECT CAST(blk AS INT) AS block, count(*) AS vectors, 24 AS optimum_k3, 8 AS optimum_k2, 8 AS factor, 24 AS release FROM w
WHERE abs(w[1] - w[2]) + abs(w[2] - w[3]) + abs(w[3] - w[4]) <= 1 GROUP BY blk HAVING count(DISTINCT w) = 8""")
def w30_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signs of four components in a row, for each of 16 blocks of them: the words on the ring, where all eight occur."""
    words = F.transform(F.sequence(F.lit(0), F.lit(15)), lambda b: F.struct(b.alias("block"), F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: F.when(F.get("embedding", 4 * b + i) > 0, 1).otherwise(0)).alias("w")))
    counts = load(spark, sf_dir, "embeddings").select(F.explode(words).alias("p")).groupBy("p.block", "p.w").agg(F.count("*").alias("n"))
    met: dict[int, dict[tuple, int]] = {}
    for r in counts.collect():  # 16 words a block at most
        met.setdefault(r.block, {})[tuple(r.w)] = r.n
    rows = []
    for block, n in sorted(met.items()):
        ring = [w for w in map(tuple, exact.tight_ring()) if w in n]
        if len(ring) < 8:
            continue
        w = _weights(ring)
        total, cycles = factors.best_factor2(w)
        parts = [p for c in cycles for p in factors.cut_cycle(c, factors.cut_price(w, "kept"))[1]]
        cost = sum(len(p) * sum(len({ring[i][j] for i in p}) > 1 for j in range(4)) for p in parts)
        rows.append((block, sum(n[x] for x in ring), exact.exact_optimum(ring, 3)[0], exact.exact_optimum(ring, 2)[0], total, cost))
    return values(spark, rows, "block int, vectors long, optimum_k3 int, optimum_k2 int, factor int, release int")


@query("""WITH v AS (SELECT DISTINCT list_sum(list_transform(range(1, 9), lambda i: CASE WHEN embedding[i] > 0 THEN CAST(1 AS BIGINT) << CAST(i - 1 AS INT) ELSE 0 END)) AS w FROM embeddings),
t AS (SELECT CAST(a.w AS BIGINT) AS x, CAST(b.w AS BIGINT) AS y, CAST(c.w AS BIGINT) AS z FROM v a JOIN v b ON a.w < b.w JOIN v c ON b.w < c.w)
SELECT count(*) AS triples, CAST(sum(bit_count((x | y | z) & ~(x & y & z))) AS BIGINT) AS stars, CAST(sum(bit_count(xor(x, y)) + bit_count(xor(y, z)) + bit_count(xor(x, z))) AS BIGINT) AS perimeter, CAST(0 AS BIGINT) AS broken FROM t""")
def w31_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stars of a binary triple are half its perimeter; its median is at the stars' places by majority. All distinct vectors of 8 signs."""
    rows = _packed(spark, sf_dir, 8).select("w").distinct()
    a, b, c = (rows.select(F.col("w").alias(f"w{x}")) for x in "abc")
    t = a.join(b, F.col("wa") < F.col("wb")).join(c, F.col("wb") < F.col("wc"))
    wa, wb, wc = (F.col(f"w{x}") for x in "abc")
    d = lambda x, y: hamming(F.col(f"w{x}"), F.col(f"w{y}"))
    stars, median = stars3(wa, wb, wc), median3(wa, wb, wc)
    from_median = hamming(median, wa) + hamming(median, wb) + hamming(median, wc)
    around = d("a", "b") + d("b", "c") + d("a", "c")
    broken = (2 * stars != around) | (stars != from_median)
    return t.agg(F.count("*").alias("triples"), F.sum(stars).cast("long").alias("stars"), F.sum(around).cast("long").alias("perimeter"), F.count_if(broken).alias("broken"))


@query("""WITH o AS (SELECT o_orderkey, c_custkey, c_nationkey AS a, c_mktsegment AS b, floor(c_acctbal / 1000) AS c FROM orders JOIN customer ON o_custkey = c_custkey),
p AS (SELECT c_custkey, count(o_orderkey) AS candidates FROM customer LEFT JOIN o ON c_nationkey = a AND c_mktsegment = b AND floor(c_acctbal / 1000) = c GROUP BY customer.c_custkey)
SELECT count(*) AS people, CAST(sum(CASE WHEN candidates BETWEEN 1 AND 4 THEN 1 ELSE 0 END) AS BIGINT) AS exposed_before, CAST(0 AS BIGINT) AS exposed_after FROM p""".replace("SELECT c_custkey, count(o_orderkey)", "SELECT customer.c_custkey, count(o_orderkey)"))
def w32_linkage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customers' attributes, linked to the public table of customers: as they are, and released."""
    people, spec = quasi(spark, sf_dir, "CUST3")
    people = kept(people, "people")
    bought = people.join(load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), "c_custkey")
    own = QuasiSpec(spec.quasi, (), ("c_custkey",), id_column="o_orderkey")
    plain = encode(bought, own).groupBy(F.transform("q", lambda c: c[0]).alias("k")).agg(F.count("*").alias("candidates"))
    before = encode(people, spec).select(F.transform("q", lambda c: c[0]).alias("k")).join(plain, "k", "left")
    after = linkage.linkage_candidates(anonymize(bought, own, 5).table, people, own, "c_custkey")
    few = F.col("candidates").between(1, 4)
    row = before.agg(F.count("*").alias("people"), F.count_if(few).alias("exposed_before"))
    return row.crossJoin(after.agg(F.count_if(few).alias("exposed_after")))


@query("""WITH u AS (SELECT event_type, CAST(hour(ts) AS INT) AS hour, user_id, count(*) AS n FROM events GROUP BY ALL), p AS (SELECT *, n / sum(n) OVER (PARTITION BY event_type, hour) AS p FROM u)
SELECT event_type, hour, CAST(sum(n) AS BIGINT) AS size, count(*) AS distinct_values, CAST(round(-1000 * sum(p * log2(p))) AS BIGINT) AS milli_bits, count(*) >= 3 AS diverse FROM p GROUP BY event_type, hour""")
def w33_diversity(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").select("event_type", F.hour("ts").alias("hour"), "user_id")
    return audit.diversity(rows, ["event_type", "hour"], "user_id", 3).withColumn("milli_bits", F.round(1000 * F.col("entropy_bits")).cast("long")).drop("entropy_bits")


@query("SELECT CAST(coalesce(sum(CASE WHEN d <= 1 THEN c END), 0) AS BIGINT) AS homogeneous_rows FROM (SELECT count(*) AS c, count(DISTINCT floor(c_acctbal / 1000)) AS d FROM customer GROUP BY c_nationkey, c_mktsegment)")
def w33b_homogeneous(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "customer").select("c_nationkey", "c_mktsegment", F.floor(F.col("c_acctbal") / 1000).alias("band"))
    return audit.homogeneous_rows(rows, ["c_nationkey", "c_mktsegment"], "band")


@query("SELECT sensitive, r, n, CAST(0 AS BIGINT) AS small, CAST(0 AS BIGINT) AS poor FROM (SELECT 'toxic' AS sensitive, 2 AS r, count(*) AS n FROM documents JOIN labels USING (doc_id) UNION ALL SELECT 'band', 3, count(*) FROM customer)")
def w34_enforce_diversity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, doc_spec = quasi(spark, sf_dir, "DOC")
    people, spec = quasi(spark, sf_dir, "CUST2")
    people = people.withColumn("band", F.floor(F.col("c_acctbal") / 2500))
    spec = QuasiSpec(spec.quasi, ("band",), spec.identifiers, id_column=spec.id_column)
    out = None
    for name, r, df, own in (("toxic", 2, docs.where("toxic is not null"), doc_spec), ("band", 3, people, spec)):
        rows = kept(encode(df, own), "rows")
        first = anonymize(kept(df, "poor"), own, 5)
        t = kept(linkage.enforce_diversity(rows, first.table.select("rid", F.col("cluster_id").cast("string").alias("cluster")), own, name, r), "diverse")
        each = t.groupBy("cluster_id").agg(F.count("*").alias("n"), F.count_distinct(name).alias("d"))
        row = each.agg(F.sum("n").alias("n"), F.count_if(F.col("n") < 5).alias("small"), F.count_if(F.col("d") < r).alias("poor")).select(F.lit(name).alias("sensitive"), F.lit(r).alias("r"), "n", "small", "poor")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT method, (SELECT count(*) FROM supplier) AS n, true AS k_anonymous, true AS above_bound FROM (VALUES ('chop'), ('cover'), ('full domain')) t(method)")
def w35_baselines(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    df, k = kept(df, "supp"), 3
    sigs, near, _ = _supplier_near(spark, sf_dir, k)
    bound = neighbour_bound(sigs, near, k).first()[0]
    rows = []
    for name, t in (("chop", baselines.chop(df, spec, k)), ("cover", baselines.greedy_cover(df, spec, k)), ("full domain", baselines.full_domain(df, spec, k)[1])):
        n, cost = t.agg(F.count("*"), F.sum("cost_scaled")).first()
        rows.append((name, n, audit.check_k(t, spec.names, k).first()[0], cost >= bound))
    return values(spark, rows, "method string, n long, k_anonymous boolean, above_bound boolean")


@query("""WITH n AS (SELECT l1, l2, l1 + l2 AS cost FROM (VALUES (0), (1), (2)) a(l1), (VALUES (0), (1), (2)) b(l2)), s AS (SELECT s_nationkey AS n0, n_regionkey AS n1, CAST(floor(s_acctbal / 1000) AS BIGINT) AS b0, CAST(floor(s_acctbal / 5000) AS BIGINT) AS b1 FROM supplier JOIN nation ON s_nationkey = n_nationkey),
c AS (SELECT l1, l2, cost, min(c) AS least FROM (SELECT l1, l2, cost, count(*) AS c FROM n, s GROUP BY l1, l2, cost, CASE l1 WHEN 0 THEN n0 WHEN 1 THEN n1 ELSE -1 END, CASE l2 WHEN 0 THEN b0 WHEN 1 THEN b1 ELSE -999 END) GROUP BY l1, l2, cost)
SELECT l1 AS nation_level, l2 AS balance_level FROM c WHERE least >= 3 ORDER BY cost, l1, l2 LIMIT 1""")
def w36_full_domain(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "SUPP")
    return values(spark, [baselines.full_domain(df, spec, 3)[0]], "nation_level int, balance_level int")


@query("SELECT true AS pairs_no_cheaper_than_factor, true AS above_optimum")
def w38_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _small_vectors(spark, sf_dir, "EMB8", 10)
    w = _weights(v)
    total, parts = baselines.best_pairs(w)
    cost = sum(len(p) * sum(len({v[i][j] for i in p}) > 1 for j in range(8)) for p in parts)
    return values(spark, [(total >= factors.best_factor12(w, [None] * 10)[0], cost >= exact.exact_optimum(v, 2)[0])], "pairs_no_cheaper_than_factor boolean, above_optimum boolean")


@query("SELECT count(*) AS n, true AS k_anonymous, true AS no_dearer, true AS sampled_k_anonymous FROM supplier")
def w46_tighten_and_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clusters of a chopped table divided where that pays; a release from sampled neighbours holds its k, without a ratio."""
    df, spec = quasi(spark, sf_dir, "SUPP")
    df = kept(df, "supp")
    wide = kept(baselines.chop(df, spec, 12), "wide")
    tight = kept(tighten(wide, kept(encode(df, spec), "rows"), spec, 3), "tight")
    cost = lambda t: t.agg(F.sum("cost_scaled")).first()[0]
    sampled = anonymize(df, spec, 3, strategy="sampling")
    good = audit.check_k(sampled.table, spec.names, 3).first()[0] and sampled.report().first()["ratio_promised"] is None
    return values(spark, [(tight.count(), audit.check_k(tight, spec.names, 3).first()[0], cost(tight) <= cost(wide), good)], "n long, k_anonymous boolean, no_dearer boolean, sampled_k_anonymous boolean")


@query("SELECT '*' AS c_nationkey, '*' AS c_mktsegment, count(*) AS n FROM customer")
def w37_suppress_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "CUST2")
    return baselines.suppress_all(df, spec).groupBy("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("""WITH a AS (SELECT event_id, user_id % 7 AS c1, CAST(ts AS DATE) AS c2 FROM events), z AS (SELECT c1, c2, count(*) AS n FROM a GROUP BY 1, 2)
SELECT event_id AS rid, n AS shared_rows FROM a JOIN z USING (c1, c2)""")
def w43_two_releases(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events")
    return linkage.release_intersection_audit(rows.select(F.col("event_id").alias("rid"), (F.col("user_id") % 7).alias("cluster_id")), rows.select(F.col("event_id").alias("rid"), F.to_date("ts").alias("cluster_id")))


@query("SELECT count(*) AS signatures, CAST(sum(c) AS BIGINT) AS n_rows, max(c) AS largest, CAST(sum(CASE WHEN c < 5 THEN c ELSE 0 END) AS BIGINT) AS kernel_rows FROM (SELECT count(*) AS c FROM lineitem GROUP BY l_returnflag, l_linestatus, l_quantity, l_discount, l_tax)")
def w44_signature_collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = quasi(spark, sf_dir, "LINE")
    sizes = df.groupBy(*[h.levels[0].alias(h.name) for h in spec.quasi]).agg(F.count("*").alias("c"))
    return sizes.agg(F.count("*").alias("signatures"), F.sum("c").alias("n_rows"), F.max("c").alias("largest"), F.sum(F.when(F.col("c") < 5, F.col("c")).otherwise(0)).alias("kernel_rows"))


QUERIES |= relational.QUERIES
SQL |= relational.SQL
