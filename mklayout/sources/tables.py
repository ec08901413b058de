"""Representative inputs: the denormalised fact, bill and ship roles with a noise dial, pages, documents and events as keyed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def order_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines with their order, customer and nation, part and supplier."""
    t = lambda n: read(spark, sf_dir, n)
    return (
        t("lineitem")
        .join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"), "left")
        .join(t("customer"), F.col("o_custkey") == F.col("c_custkey"), "left")
        .join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"), "left")
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey"), "left")
        .join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"), "left")
    )


def bill_ship(spark: SparkSession, sf_dir: str, per_mille: int = 50) -> DataFrame:
    """Two customer roles that differ on about per_mille of the orders' lines, a derived group, and an integer row id."""
    customers = read(spark, sf_dir, "customer").count()
    rows = read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    noisy = (F.col("l_orderkey") * 7919) % 1000 < per_mille
    ship = F.when(noisy, (F.col("o_custkey") * 31 + F.col("l_orderkey") * 17) % customers).otherwise(F.col("o_custkey"))
    return rows.select(F.col("o_custkey").alias("bill_cust"), ship.alias("ship_cust"), F.floor(F.col("o_custkey") / 5).alias("bill_demo"), "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice")


def pages_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read(spark, sf_dir, "pages")
    return p.select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_extract("html", "<title>(.*?)</title>", 1).alias("title"))


def documents_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = read(spark, sf_dir, "documents")
    return d.select("doc_id", F.md5("text").alias("whole"), F.md5(F.substring("text", 1, 60)).alias("start"), "source", "lang", "n_chars")


def events_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events")
    return e.select("event_id", "ts", "user_id", "event_type", "value", F.get_json_object("props", "$.k").alias("k"))
