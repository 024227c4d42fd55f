"""Quasi-identifier sets over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.hierarchy import Hierarchy
from .schema import QuasiSpec
from .sources.tables import load


def quasi(spark: SparkSession, sf_dir: str, tag: str) -> tuple[DataFrame, QuasiSpec]:
    """The table and the roles of its columns, by a short tag such as CUST3."""
    H = Hierarchy
    t = lambda name: load(spark, sf_dir, name)
    if tag in ("CUST2", "CUST3"):
        df = t("customer").join(t("nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey"), "c_nationkey")
        nation = H.of("c_nationkey", ["c_nationkey", "n_regionkey"], F.col("c_nationkey"), F.col("n_regionkey"))
        attrs = (nation, H.suppress("c_mktsegment")) + ((H.bands("c_acctbal", [1000, 5000]),) if tag == "CUST3" else ())
        return df.withColumn("balance", F.col("c_acctbal")), QuasiSpec(attrs, ("balance",), ("c_name",), id_column="c_custkey")
    if tag == "SUPP":
        df = t("supplier").join(t("nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_regionkey"), "s_nationkey")
        nation = H.of("s_nationkey", ["s_nationkey", "n_regionkey"], F.col("s_nationkey"), F.col("n_regionkey"))
        return df, QuasiSpec((nation, H.bands("s_acctbal", [1000, 5000])), (), ("s_name",), id_column="s_suppkey")
    if tag == "PART":
        kind = F.when(F.col("p_type").isin("LARGE", "MEDIUM", "SMALL"), "size").otherwise("make")
        attrs = (H.suppress("p_brand"), H.of("p_type", ["p_type"], F.col("p_type"), kind), H.of("p_size", ["p_size"], F.col("p_size"), F.floor(F.col("p_size") / 5), F.floor(F.col("p_size") / 25)))
        return t("part"), QuasiSpec(attrs, ("p_retailprice",), ("p_name",), id_column="p_partkey")
    if tag in ("ORD-D", "ORD-M"):
        levels = ("day", "month", "quarter", "year")[tag == "ORD-M" :]
        return t("orders"), QuasiSpec((H.suppress("o_orderstatus"), H.suppress("o_orderpriority"), H.dates("o_orderdate", levels)), ("o_totalprice",), ("o_custkey",), id_column="o_orderkey")
    if tag == "LINE":
        quantity = H.of("l_quantity", ["l_quantity"], F.col("l_quantity"), F.floor(F.col("l_quantity") / 10))
        attrs = (H.suppress("l_returnflag"), H.suppress("l_linestatus"), quantity, H.suppress("l_discount"), H.suppress("l_tax"))
        # the table has no key: rows are numbered by a hash of all their values, equal rows by a counter of their own
        return t("lineitem"), QuasiSpec(attrs, ("l_extendedprice",))
    if tag == "EVTH":
        part = F.floor(F.hour("ts") / 6)
        attrs = (H.suppress("event_type"), H.of("hour", ["ts"], F.hour("ts"), part), H.of("day", ["ts"], F.to_date("ts")))
        return t("events"), QuasiSpec(attrs, ("user_id",), id_column="event_id")
    if tag == "EVT":
        attrs = (H.of("user_id", ["user_id"], F.col("user_id"), F.floor(F.col("user_id") / 10), F.floor(F.col("user_id") / 50)), H.suppress("event_type"), H.dates("ts", ("day", "month"), name="day"))
        return t("events"), QuasiSpec(attrs, ("value",), id_column="event_id")
    if tag == "DOC":
        df = t("documents").select("doc_id", "lang", "source", "n_chars").join(t("labels"), "doc_id", "left")
        size = F.floor(F.log2(F.col("n_chars") + 1))
        attrs = (H.suppress("lang"), H.suppress("source"), H.of("size", ["n_chars"], size, F.floor(size / 4)))
        return df, QuasiSpec(attrs, ("toxic",), id_column="doc_id")
    if tag == "LAB":
        return t("labels"), QuasiSpec((H.suppress("quality"), H.suppress("toxic")), id_column="doc_id")
    if tag.startswith("EMB"):
        n = int(tag[3:])
        df = t("embeddings").select("vec_id", "label", *[(F.col("embedding")[i] > 0).cast("int").alias(f"s{i}") for i in range(n)])
        return df, QuasiSpec(tuple(H.suppress(f"s{i}") for i in range(n)), ("label",), id_column="vec_id")
    if tag == "PAGE":
        df = t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.size(F.split(F.parse_url("url", F.lit("PATH")), "/")).alias("depth"), F.length("html").alias("html_chars"))
        suffix = F.concat_ws(".", F.slice(F.split("host", r"\."), -2, 2))
        return df, QuasiSpec((H.of("host", ["host"], F.col("host"), suffix), H.suppress("depth")), ("html_chars",), id_column="page_id")
    if tag == "CONV":
        df = t("conversations").select("role", "turn", F.length("text").alias("chars"))
        attrs = (H.suppress("role"), H.of("turn", ["turn"], F.col("turn"), F.floor(F.col("turn") / 2), F.floor(F.col("turn") / 4)), H.of("chars", ["chars"], F.floor(F.col("chars") / 100), F.floor(F.col("chars") / 1000)))
        return df, QuasiSpec(attrs)
    raise ValueError(f"unknown tag {tag}")
