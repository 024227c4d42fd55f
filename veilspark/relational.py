"""Relational, SQL-surface and streaming queries that users of releases need around the methods.

Where one SQL text means the same in Spark and in the oracle, it is given once and Spark plans it from views over the tables.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources.tables import kept, load, scratch
from .streaming.windows import each_batch, event_stream, finished, pooled, windowed_counts

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _sql(name: str, text: str, oracle: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        for t in TABLES:
            if t in text:
                load(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(text)

    run.__name__ = name
    QUERIES[name], SQL[name] = run, oracle or text


def query(sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


_BAND = "CAST(floor(c_acctbal / 1000) * 1000 AS BIGINT)"
_sql("r01_scan_project_filter", f"SELECT c_custkey, c_nationkey, {_BAND} AS band FROM customer WHERE c_acctbal > 0 AND c_mktsegment = 'BUILDING'")
_sql("r02_predicates", "SELECT p_partkey, p_type FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('LARGE', 'PROMO') AND (p_brand LIKE 'Brand%1' OR p_retailprice < 1200) AND NOT p_size = 7")
_sql("r03_null_safe", "SELECT count(*) AS n, CAST(sum(CASE WHEN toxic IS NOT DISTINCT FROM NULL THEN 1 ELSE 0 END) AS BIGINT) AS unlabelled FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
_sql("r04_inner", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
_sql("r05_left", "SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
_sql("r06_full", "SELECT coalesce(a.u, b.u) AS user_id, a.n AS views, b.n AS rest FROM (SELECT user_id AS u, count(*) AS n FROM events WHERE event_type = 'view' GROUP BY user_id) a FULL JOIN (SELECT user_id AS u, count(*) AS n FROM events WHERE event_type <> 'view' GROUP BY user_id) b ON a.u = b.u")
_sql(
    "r07_semi_small_classes",
    f"SELECT c_custkey FROM customer LEFT SEMI JOIN (SELECT c_nationkey AS k1, c_mktsegment AS k2, {_BAND} AS k3 FROM customer GROUP BY 1, 2, 3 HAVING count(*) < 2) s ON c_nationkey = k1 AND c_mktsegment = k2 AND {_BAND} = k3",
    f"SELECT c_custkey FROM customer SEMI JOIN (SELECT c_nationkey AS k1, c_mktsegment AS k2, {_BAND} AS k3 FROM customer GROUP BY 1, 2, 3 HAVING count(*) < 2) s ON c_nationkey = k1 AND c_mktsegment = k2 AND {_BAND} = k3",
)
_sql("r08_anti_missing_leaf", "SELECT n_nationkey FROM nation LEFT ANTI JOIN supplier ON n_nationkey = s_nationkey", "SELECT n_nationkey FROM nation ANTI JOIN supplier ON n_nationkey = s_nationkey")
_sql("r09_cross", "SELECT r_name, o_orderstatus FROM region CROSS JOIN (SELECT DISTINCT o_orderstatus FROM orders) o")
_sql("r10_theta_bound", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) < 50")
_sql("r11_range_band", "SELECT lo, count(*) AS n FROM (SELECT CAST(floor(s_acctbal / 1000) * 1000 AS BIGINT) AS lo FROM supplier GROUP BY 1) b JOIN customer ON c_acctbal >= lo AND c_acctbal < lo + 1000 GROUP BY lo")
_sql(
    "r12_asof_event",
    "SELECT event_id, prior_id FROM (SELECT e.event_id, p.event_id AS prior_id, row_number() OVER (PARTITION BY e.event_id ORDER BY p.ts DESC, p.event_id DESC) AS r FROM events e JOIN events p ON e.user_id = p.user_id AND p.event_type = 'view' AND p.ts < e.ts WHERE e.event_type = 'purchase') x WHERE r = 1",
)
_sql("r13_self_pairs", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
_sql("r14_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
_sql("r15_hash_agg", "SELECT o_orderstatus, o_orderpriority, count(*) AS n, min(o_totalprice) AS lo, max(o_totalprice) AS hi, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM orders GROUP BY o_orderstatus, o_orderpriority")
_sql("r16_distinct", "SELECT count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types FROM events")
_sql("r18_rollup_hierarchy", "SELECT n_regionkey, n_nationkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
_sql("r19_cube_qi_subsets", "SELECT l_returnflag, l_linestatus, l_discount, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus, l_discount)")
_sql("r20_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
_sql(
    "r21_pivot",
    "SELECT * FROM (SELECT o_orderpriority, o_orderstatus FROM orders) PIVOT (count(*) FOR o_orderstatus IN ('F' AS f, 'O' AS o, 'P' AS p))",
    "SELECT o_orderpriority, nullif(sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END), 0)::BIGINT AS f, nullif(sum(CASE WHEN o_orderstatus = 'O' THEN 1 ELSE 0 END), 0)::BIGINT AS o, nullif(sum(CASE WHEN o_orderstatus = 'P' THEN 1 ELSE 0 END), 0)::BIGINT AS p FROM orders GROUP BY o_orderpriority",
)
_sql("r22_unpivot", "SELECT doc_id, name, value FROM labels UNPIVOT (value FOR name IN (quality, toxic))")
_sql("r23_having_small", "SELECT p_brand, p_type, p_size, count(*) AS n FROM part GROUP BY p_brand, p_type, p_size HAVING count(*) < 2")
_sql("r24_count_if", "SELECT event_type, count_if(value > 50) AS high FROM events GROUP BY event_type")
_sql(
    "r25_collect_sorted",
    "SELECT n_regionkey, array_join(array_sort(collect_set(n_name)), ',') AS names FROM nation GROUP BY n_regionkey",
    "SELECT n_regionkey, array_to_string(list_sort(list(DISTINCT n_name)), ',') AS names FROM nation GROUP BY n_regionkey",
)
_sql("r26_bit_aggs", "SELECT c_mktsegment, bit_and(c_nationkey) AS a, bit_or(c_nationkey) AS o, bit_xor(c_nationkey) AS x FROM customer GROUP BY c_mktsegment")
_sql("r27_percentile", "SELECT event_type, round(percentile_cont(0.5) WITHIN GROUP (ORDER BY value), 6) AS median FROM events GROUP BY event_type")
_sql("r28_mode_ties", "SELECT source, lang FROM (SELECT source, lang, row_number() OVER (PARTITION BY source ORDER BY count(*) DESC, lang) AS r FROM documents GROUP BY source, lang) x WHERE r = 1")
_sql("r29_listagg", "SELECT n_regionkey, listagg(n_name, '|') WITHIN GROUP (ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, string_agg(n_name, '|' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
_sql("r30_rank_family", "SELECT event_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM (SELECT event_id, event_type, CAST(floor(value) AS INT) AS v FROM events) e WINDOW w AS (PARTITION BY event_type ORDER BY v, event_id)")
_sql("r31_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before_, lead(event_id, 2, -1) OVER w AS after2 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
_sql("r32_first_last_nth", "SELECT o_orderkey, first_value(o_orderkey) OVER w AS f, last_value(o_orderkey) OVER w AS l, nth_value(o_orderkey, 2) OVER w AS n2 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
_sql("r33_running_sum_pack", "SELECT sig, n, CAST(sum(n) OVER (ORDER BY sig ROWS UNBOUNDED PRECEDING) AS BIGINT) AS total FROM (SELECT min(s_suppkey) AS sig, count(*) AS n FROM supplier GROUP BY s_nationkey) g")
_sql("r34_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")
_sql("r35_ntile", "SELECT c_custkey, ntile(4) OVER (ORDER BY c_acctbal, c_custkey) AS q FROM customer")
_sql("r36_class_size_window", "SELECT doc_id, count(*) OVER (PARTITION BY lang, source) AS class_size FROM documents")
_sql("r37_sort_nulls", "SELECT doc_id, quality FROM (SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id) x ORDER BY quality NULLS FIRST, doc_id LIMIT 50")
_sql("r38_limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
_sql("r39_topk_per_key", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) x WHERE r <= 3")
_sql("r40_union", "SELECT o_orderstatus AS s FROM orders UNION SELECT l_linestatus FROM lineitem")
_sql("r41_intersect", "SELECT c_nationkey AS n FROM customer INTERSECT SELECT s_nationkey FROM supplier")
_sql("r42_except", "SELECT n_nationkey AS n FROM nation EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
_sql("r43_except_all", "SELECT c_nationkey AS n FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
_sql("r44_strings", "SELECT c_custkey, upper(substring(c_name, 1, 4)) AS head, length(c_name) AS n, lpad(CAST(c_nationkey AS VARCHAR(10)), 4, '0') AS code, reverse(c_mktsegment) AS rev, replace(c_name, '#', '-') AS dashed, split_part(c_name, '#', 2) AS tail, translate(c_mktsegment, 'AEIOU', '*****') AS hidden FROM customer")
_sql("r45_url_parts", "SELECT page_id, parse_url(url, 'HOST') AS host FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]*)', 1) AS host FROM pages")
_sql("r46_regex", r"SELECT doc_id, regexp_replace(substring(text, 1, 200), '[0-9]+', '#') AS masked FROM documents WHERE text IS NOT NULL", r"SELECT doc_id, regexp_replace(substring(text, 1, 200), '[0-9]+', '#', 'g') AS masked FROM documents WHERE text IS NOT NULL")
_sql("r47_hash_pseudonym", "SELECT c_custkey, md5(c_name) AS m, sha2(c_name, 256) AS s FROM customer", "SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s FROM customer")
_sql("r48_date_levels", "SELECT o_orderkey, date_format(o_orderdate, 'yyyy-MM') AS month, year(o_orderdate) AS y, quarter(o_orderdate) AS q FROM orders", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month, CAST(year(o_orderdate) AS INT) AS y, CAST(quarter(o_orderdate) AS INT) AS q FROM orders")
_sql("r49_date_math", "SELECT o_orderkey, datediff(date '1998-12-31', CAST(o_orderdate AS DATE)) AS days, dayofmonth(o_orderdate) AS dom FROM orders", "SELECT o_orderkey, CAST(date '1998-12-31' - CAST(o_orderdate AS DATE) AS INT) AS days, CAST(dayofmonth(o_orderdate) AS INT) AS dom FROM orders")
_sql("r50_hour_parts", "SELECT event_type, CAST(floor(hour(ts) / 6) AS INT) AS part, count(*) AS n FROM events GROUP BY 1, 2")
_sql("r51_bands", f"SELECT {_BAND} AS band, count(*) AS n FROM customer GROUP BY 1")
_sql("r52_bitcount", "SELECT c_custkey, bit_count(c_nationkey) AS ones, CAST(c_nationkey & 7 AS INT) AS low FROM customer", "SELECT c_custkey, CAST(bit_count(c_nationkey) AS INT) AS ones, CAST(c_nationkey & 7 AS INT) AS low FROM customer")
_sql("r53_rounding", "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS lo, CAST(ceil(p_retailprice) AS BIGINT) AS hi, greatest(p_size, 10) AS g, least(p_size, 10) AS l, abs(p_size - 25) AS a FROM part")
_sql("r54_array_sign_bits", "SELECT vec_id, array_join(transform(slice(embedding, 1, 8), x -> CASE WHEN x > 0 THEN '1' ELSE '0' END), '') AS bits FROM embeddings", "SELECT vec_id, array_to_string(list_transform(embedding[1:8], lambda x: CASE WHEN x > 0 THEN '1' ELSE '0' END), '') AS bits FROM embeddings")
_sql("r55_array_hof", "SELECT vec_id, size(filter(embedding, x -> x > 0)) AS positive, exists(embedding, x -> x > 0.3) AS has_large, forall(embedding, x -> x < 1) AS bounded FROM embeddings", "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS has_large, len(list_filter(embedding, lambda x: NOT x < 1)) = 0 AS bounded FROM embeddings")
_sql("r56_explode", "SELECT vec_id, pos, CAST(sign(x) AS INT) AS s FROM embeddings LATERAL VIEW posexplode(slice(embedding, 1, 4)) e AS pos, x", "SELECT vec_id, CAST(unnest(range(0, 4)) AS INT) AS pos, CAST(sign(unnest(embedding[1:4])) AS INT) AS s FROM embeddings")
_sql("r57_array_sets", "SELECT conv_id, array_join(array_sort(array_distinct(collect_list(role))), '+') AS roles FROM conversations GROUP BY conv_id", "SELECT conv_id, array_to_string(list_sort(list_distinct(list(role))), '+') AS roles FROM conversations GROUP BY conv_id")
_sql("r58_map_lookup", "SELECT o_orderstatus, element_at(map('F', 'filled', 'O', 'open', 'P', 'partial'), o_orderstatus) AS label, count(*) AS n FROM orders GROUP BY 1, 2", "SELECT o_orderstatus, CASE o_orderstatus WHEN 'F' THEN 'filled' WHEN 'O' THEN 'open' WHEN 'P' THEN 'partial' END AS label, count(*) AS n FROM orders GROUP BY 1, 2")
_sql("r59_json_props", "SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
_sql("r60_variant", "SELECT event_id, variant_get(parse_json(props), '$.k', 'int') AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
_sql("r61_struct", "SELECT s.a AS name, s.b AS region FROM (SELECT named_struct('a', n_name, 'b', n_regionkey) AS s FROM nation) x", "SELECT n_name AS name, n_regionkey AS region FROM nation")
_sql("r62_conditional", "SELECT d.doc_id, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t, CASE WHEN n_chars > 1000 THEN 'long' ELSE 'short' END AS size FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
_sql("r63_try_cast", "SELECT doc_id, try_cast(substring(source, 4) AS INT) AS s FROM documents")
_sql(
    "r68_recursive_closure",
    "WITH RECURSIVE up(leaf, node, level) AS (SELECT CAST(n_nationkey AS STRING), CAST(n_nationkey AS STRING), 0 FROM nation UNION ALL SELECT leaf, CASE WHEN level = 0 THEN concat('R', CAST(n_regionkey AS STRING)) ELSE '*' END, level + 1 FROM up JOIN nation ON CAST(n_nationkey AS STRING) = leaf WHERE level < 2) SELECT leaf, node, level FROM up",
    "SELECT CAST(n_nationkey AS VARCHAR) AS leaf, CASE level WHEN 0 THEN CAST(n_nationkey AS VARCHAR) WHEN 1 THEN 'R' || CAST(n_regionkey AS VARCHAR) ELSE '*' END AS node, level FROM nation, (VALUES (0), (1), (2)) l(level)",
)
_sql("r69_pipe_syntax", "FROM customer |> WHERE c_acctbal < 0 |> AGGREGATE count(*) AS n GROUP BY c_mktsegment", "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal < 0 GROUP BY c_mktsegment")


@query()
def r17_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query(f"SELECT {_BAND} AS band, count(*) AS n FROM customer GROUP BY 1")
def r64_sql_udf_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION generalize_band(x DOUBLE, width INT) RETURNS BIGINT RETURN CAST(floor(x / width) * width AS BIGINT)")
    return load(spark, sf_dir, "customer").groupBy(F.expr("generalize_band(c_acctbal, 1000)").alias("band")).agg(F.count("*").alias("n"))


@query("""SELECT CAST(n AS INT) AS length, parts, CAST(CASE WHEN n <= 5 THEN CASE WHEN n = 3 THEN 1 ELSE 0 END ELSE n // 3 - n % 3 END AS INT) AS threes, CAST(CASE WHEN n <= 5 THEN CASE WHEN n = 4 THEN 1 ELSE 0 END ELSE n % 3 END AS INT) AS fours
FROM (SELECT n, count(*) AS parts FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_partkey) GROUP BY n) WHERE n >= 3""")
def r65_udtf_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How a cycle through all lines of a part is cut, for each length that parts have."""
    from .operators.factors import cut_sizes

    @F.udtf(returnType="length int, threes int, fours int")
    class CycleCuts:
        def eval(self, length: int) -> Iterator[tuple]:
            sizes = cut_sizes(length)
            yield length, sizes.count(3), sizes.count(4)

    spark.udtf.register("cycle_cuts", CycleCuts)
    load(spark, sf_dir, "lineitem").createOrReplaceTempView("lineitem")
    sizes = "SELECT n, count(*) AS parts FROM (SELECT CAST(count(*) AS INT) AS n FROM lineitem GROUP BY l_partkey) WHERE n >= 3 GROUP BY n"
    return spark.sql(f"SELECT c.length, t.parts, c.threes, c.fours FROM ({sizes}) t, LATERAL cycle_cuts(n) c")


@query("SELECT a.vec_id AS a, b.vec_id AS b, CAST(list_sum(list_transform(range(1, 65), lambda i: CASE WHEN (a.embedding[i] > 0) <> (b.embedding[i] > 0) THEN 1 ELSE 0 END)) AS BIGINT) AS d FROM embeddings a JOIN embeddings b ON a.vec_id + 1 = b.vec_id")
def r66_pandas_udf_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("long")
    def sign_distance(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([int(((p > 0) != (q > 0)).sum()) for p, q in zip(x, y, strict=True)])

    rows = load(spark, sf_dir, "embeddings")
    a, b = rows.alias("a"), rows.alias("b")
    return a.join(b, F.col("a.vec_id") + 1 == F.col("b.vec_id")).select(F.col("a.vec_id").alias("a"), F.col("b.vec_id").alias("b"), sign_distance("a.embedding", "b.embedding").alias("d"))


@query("SELECT s_nationkey AS nation, count(*) AS n, max(s_suppkey) - min(s_suppkey) AS span FROM supplier GROUP BY s_nationkey")
def r67_grouped_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    def span(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"nation": [int(pdf["s_nationkey"].iloc[0])], "n": [len(pdf)], "span": [int(pdf["s_suppkey"].max() - pdf["s_suppkey"].min())]})

    return load(spark, sf_dir, "supplier").select("s_nationkey", "s_suppkey").groupBy("s_nationkey").applyInPandas(span, "nation int, n long, span long")


def _round_trip(name: str, form: str, options: dict[str, str]) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        import uuid

        rows = load(spark, sf_dir, "supplier")
        path = f"{scratch(spark)}/{form}-{uuid.uuid4().hex}"
        rows.write.format(form).options(**options).save(path)
        return spark.read.format(form).options(**options).schema(rows.schema).load(path)

    run.__name__ = name
    QUERIES[name], SQL[name] = run, "SELECT * FROM supplier"


for _name, _form, _options in (("r70_parquet", "parquet", {}), ("r71_csv_roundtrip", "csv", {"header": "true"}), ("r72_json_roundtrip", "json", {}), ("r73_orc_roundtrip", "orc", {})):
    _round_trip(_name, _form, _options)


@query("SELECT o_orderkey, o_orderstatus, CAST(year(o_orderdate) AS INT) AS y FROM orders WHERE year(o_orderdate) = 1996")
def r74_partitioned_write(spark: SparkSession, sf_dir: str) -> DataFrame:
    import uuid

    path = f"{scratch(spark)}/by-year-{uuid.uuid4().hex}"
    load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", F.year("o_orderdate").alias("y")).write.partitionBy("y").parquet(path)
    return spark.read.parquet(path).where("y = 1996")


_sql("s04_late_rows", "SELECT count(*) AS n, CAST(sum(CASE WHEN ts < m - INTERVAL 2 HOUR THEN 1 ELSE 0 END) AS BIGINT) AS late FROM (SELECT ts, max(ts) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS m FROM events) x")
_DAY = "date_trunc('day', ts)"
_LAST = "(SELECT max(ts) FROM events) - INTERVAL 2 HOUR"


@query(f"SELECT {_DAY} AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING {_DAY} + INTERVAL 1 DAY <= {_LAST}")
def s01_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return finished(windowed_counts(event_stream(spark, sf_dir), "1 day", None, ["event_type"]))


@query(f"SELECT w AS window_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([{_DAY} - INTERVAL 12 HOUR, {_DAY}, {_DAY} + INTERVAL 12 HOUR]) AS w, ts FROM events) WHERE ts >= w AND ts < w + INTERVAL 1 DAY AND w + INTERVAL 1 DAY <= {_LAST} GROUP BY 1, 2")
def s02_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return finished(windowed_counts(event_stream(spark, sf_dir), "1 day", "12 hours", ["event_type"]))


@query(f"""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM e)
SELECT user_id, min(ts) AS session_start, count(*) AS n FROM s GROUP BY user_id, s.n HAVING max(ts) + INTERVAL 6 HOUR <= {_LAST}""")
def s03_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = event_stream(spark, sf_dir).withWatermark("ts", "2 hours").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return finished(rows.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("session_start"), "n"))


@query("SELECT DISTINCT user_id, event_type FROM events")
def s05_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return finished(event_stream(spark, sf_dir).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]))


@query("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def s06_stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    people = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    return finished(event_stream(spark, sf_dir).join(people, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@query("SELECT a.event_id AS viewed, b.event_id AS bought FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY")
def s07_stream_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    side = lambda kind, name: event_stream(spark, sf_dir).where(F.col("event_type") == kind).select(F.col("event_id").alias(name), F.col("user_id").alias(f"u_{name}"), F.col("ts").alias(f"t_{name}")).withWatermark(f"t_{name}", "2 hours")
    a, b = side("view", "viewed"), side("purchase", "bought")
    near = (F.col("u_viewed") == F.col("u_bought")) & (F.col("t_bought") >= F.col("t_viewed")) & (F.col("t_bought") <= F.col("t_viewed") + F.expr("interval 1 day"))
    return finished(a.join(b, near).select("viewed", "bought"))


@query("SELECT count(*) AS n, true AS k_anonymous FROM events")
def s08_foreach_batch_release(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .fixtures import quasi
    from .operators.audit import check_k
    from .plans.release import anonymize

    _, spec = quasi(spark, sf_dir, "EVTH")
    out = each_batch(event_stream(spark, sf_dir), lambda batch: anonymize(batch, spec, 3).table.select("rid", *spec.names), "rid long, event_type string, hour string, day string")
    out = kept(out, "released")
    return spark.createDataFrame([(out.count(), check_k(out, spec.names, 3).first()[0])], "n long, k_anonymous boolean")


@query("SELECT event_type AS key, CASE WHEN count(*) >= 5 THEN count(*) END AS released FROM events GROUP BY event_type HAVING count(*) >= 5")
def s09_stateful_pool(spark: SparkSession, sf_dir: str) -> DataFrame:
    return finished(pooled(event_stream(spark, sf_dir).select("event_type"), "event_type", 5)).groupBy("key").agg(F.sum("released").alias("released"))


@query(f"SELECT {_DAY} AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING {_DAY} + INTERVAL 1 DAY <= {_LAST} AND count(*) >= 60")
def s10_k_filtered_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return finished(windowed_counts(event_stream(spark, sf_dir), "1 day", None, ["event_type"], k=60))


@query("SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1, 2")
def w42_events_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))


@query("SELECT item_id, substring(text, 1, 8) AS head, substring(text, 1, 3) AS stem, CAST(floor(length(text) / 100) * 100 AS BIGINT) AS band FROM benchmark")
def w45_benchmark_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .functions.hierarchy import Hierarchy, generalize

    rows = load(spark, sf_dir, "benchmark").withColumn("chars", F.length("text"))
    head, size = Hierarchy.prefix("text", [8, 3]), Hierarchy.bands("chars", [100])
    return rows.select("item_id", generalize(head, 1).alias("head"), generalize(head, 2).alias("stem"), generalize(size, 0).cast("long").alias("band"))


