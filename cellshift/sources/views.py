"""Tables and derived views of the given schema. Measures are exact integers (cents), so sums have no rounding."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
SALES_DIMS = ("linestatus", "returnflag", "orderstatus", "orderpriority", "mktsegment", "c_region", "s_region", "ptype", "ship_year", "linenumber")


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def cents(column: str):
    return F.round(F.col(column) * 100).cast("long")


def sales10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten dimensions over a seven-table star, one row per line item; the dimension tables are broadcast by their size."""
    t = lambda n, *c: load(spark, sf_dir, n, list(c))
    line = t("lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_returnflag", "l_linestatus", "l_shipdate")
    places = t("nation", "n_nationkey", "n_regionkey").join(t("region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    customer = t("customer", "c_custkey", "c_nationkey", "c_mktsegment").join(places, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("c_mktsegment").alias("mktsegment"), F.col("r_name").alias("c_region"))
    supplier = t("supplier", "s_suppkey", "s_nationkey").join(places, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("r_name").alias("s_region"))
    orders = t("orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    part = t("part", "p_partkey", "p_type")
    joined = (
        line.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
    )
    return joined.select(
        F.col("l_linestatus").alias("linestatus"), F.col("l_returnflag").alias("returnflag"), F.col("o_orderstatus").alias("orderstatus"), F.col("o_orderpriority").alias("orderpriority"),
        "mktsegment", "c_region", "s_region", F.col("p_type").alias("ptype"), F.year("l_shipdate").alias("ship_year"), F.col("l_linenumber").alias("linenumber"),
        cents("l_extendedprice").alias("cents"), F.col("l_quantity").cast("long").alias("qty"),
    )


def events4(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events", ["ts", "user_id", "event_type", "value", "props"])
    k = F.get_json_object("props", "$.k").cast("long")
    return e.select("event_type", F.pmod("user_id", F.lit(10)).alias("ub"), F.pmod(k, F.lit(10)).alias("kb"), F.floor(F.hour("ts") / 6).cast("int").alias("hb"), cents("value").alias("cents"))


def baskets(spark: SparkSession, sf_dir: str, item: str = "p_brand") -> DataFrame:
    """(tid, item, price): one row per order and item, the price summed."""
    line = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_extendedprice"])
    part = load(spark, sf_dir, "part", ["p_partkey", item] if item != "p_partkey" else ["p_partkey"])
    rows = line.join(part, F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy(F.col("l_orderkey").alias("tid"), F.col(item).cast("string").alias("item")).agg(F.sum(cents("l_extendedprice")).alias("price"))


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer", ["c_mktsegment", "c_nationkey", "c_acctbal"])
    return c.select("c_mktsegment", "c_nationkey", (cents("c_acctbal") - 450_000).alias("centred"))


def doc_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents", ["doc_id", "lang", "source", "n_chars"])
    return d.join(load(spark, sf_dir, "labels"), "doc_id").select("lang", "source", "quality", "toxic", "n_chars")


def talk_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations", ["role", "turn", "text"])
    return c.select("role", "turn", F.length("text").cast("long").alias("n_chars"))
