"""Exception sets and the stored forms of their index."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import backmap, exceptions, hybrid
from .inputs import BILL_SHIP, MODULO, ROLES, modulo_layout, roles
from .registry import query

#: Two keys that are both exceptional in places: rows in slots of their supplier.
BY_SUPPLIER = BILL_SHIP + """, sl AS (SELECT *, l_suppkey % 4 AS slot FROM bs WHERE bill_cust % 3 = 0 OR l_suppkey % 4 = 1),
 xb AS (SELECT bill_cust AS v FROM sl GROUP BY 1 HAVING min(slot) <> max(slot)), xs AS (SELECT ship_cust AS v FROM sl GROUP BY 1 HAVING min(slot) <> max(slot))
"""


def by_supplier(spark, sf_dir):
    rows = roles(spark, sf_dir).where("bill_cust % 3 = 0 or l_suppkey % 4 = 1")
    return rows.withColumn("slot", F.pmod("l_suppkey", F.lit(4)).cast("int"))


@query("index__values", MODULO + "SELECT v AS value FROM xs")
def values(spark, sf_dir):
    plain = modulo_layout(spark, sf_dir).df.drop("x_bill_cust", "x_ship_cust")
    return exceptions.build_exception_index(plain, ROLES, "values").shards["ship_cust"]


@query("index__conflict_values", BILL_SHIP + "SELECT DISTINCT ship_cust AS value FROM bs WHERE l_linenumber = 7")
def conflict_values(spark, sf_dir):
    """Values of rows that a graph's parts disagree on are exceptional although all their rows are in one slot."""
    rows = roles(spark, sf_dir).withColumn("slot", F.lit(0)).withColumn("conflict", F.col("l_linenumber") == 7)
    return exceptions.build_exception_index(rows, ROLES, "values").shards["ship_cust"]


@query("index__conflict_flags", BILL_SHIP + ", c AS (SELECT DISTINCT ship_cust AS v FROM bs WHERE l_linenumber = 7), d AS (SELECT DISTINCT bill_cust AS v FROM bs WHERE l_linenumber = 7) SELECT count(*) FILTER (bill_cust IN (FROM d)) AS bill, count(*) FILTER (ship_cust IN (FROM c)) AS ship FROM bs")
def conflict_flags(spark, sf_dir):
    rows = roles(spark, sf_dir).withColumn("slot", F.lit(0)).withColumn("conflict", F.col("l_linenumber") == 7)
    return exceptions.with_flags(rows, ROLES).agg(F.count_if("x_bill_cust").alias("bill"), F.count_if("x_ship_cust").alias("ship"))


@query("index__closed_under_value", BILL_SHIP + "SELECT count(*) AS rows FROM bs WHERE ship_cust IN (SELECT ship_cust FROM bs WHERE l_linenumber = 7)")
def closed_under_value(spark, sf_dir):
    """A shared set of rows becomes a key's exception set once it holds all rows of its values."""
    rows = roles(spark, sf_dir).withColumn("odd", F.col("l_linenumber") == 7)
    return backmap.close_under_value(rows, "ship_cust", "odd").agg(F.count_if("odd").alias("rows"))


@query("index__flags", MODULO + "SELECT l_orderkey, l_linenumber, l_partkey, false AS x_bill_cust, ship_cust IN (FROM xs) AS x_ship_cust FROM sl")
def flags(spark, sf_dir):
    return modulo_layout(spark, sf_dir).df.select("l_orderkey", "l_linenumber", "l_partkey", "x_bill_cust", "x_ship_cust")


@query("index__rowid_shards", MODULO + "SELECT CAST(slot AS INT) AS slot, count(*) AS rows FROM sl WHERE ship_cust IN (FROM xs) GROUP BY 1")
def rowid_shards(spark, sf_dir):
    return exceptions.build_exception_index(modulo_layout(spark, sf_dir).df, ROLES, "rowid").shards["ship_cust"].groupBy("slot").agg(F.count("*").alias("rows"))


@query("index__bitmap", MODULO + "SELECT CAST(slot AS INT) AS slot, count(*) AS rows FROM sl WHERE ship_cust IN (FROM xs) GROUP BY 1")
def bitmap(spark, sf_dir):
    shards = exceptions.build_exception_index(modulo_layout(spark, sf_dir).df, ROLES, "bitmap").shards["ship_cust"]
    return shards.groupBy("slot").agg(F.sum(F.bitmap_count("bits")).alias("rows"))


@query("index__shared", MODULO + "SELECT count(*) AS rows FROM sl WHERE ship_cust IN (FROM xs)")
def shared(spark, sf_dir):
    return exceptions.build_exception_index(modulo_layout(spark, sf_dir).df, ROLES, "shared").shards["*"].agg(F.count("*").alias("rows"))


@query("index__composite", BY_SUPPLIER + "SELECT count(*) AS rows, count(*) FILTER (bill_cust IN (FROM xb)) AS bill, count(*) FILTER (ship_cust IN (FROM xs)) AS ship, count(*) FILTER (bill_cust IN (FROM xb) AND ship_cust IN (FROM xs)) AS both_keys FROM sl")
def composite(spark, sf_dir):
    """For both keys together a row is exceptional only if it is for each."""
    laid = exceptions.with_flags(by_supplier(spark, sf_dir), ROLES)
    return laid.agg(F.count("*").alias("rows"), F.count_if("x_bill_cust").alias("bill"), F.count_if("x_ship_cust").alias("ship"), F.count_if(exceptions.composite_flag(["x_bill_cust", "x_ship_cust"])).alias("both_keys"))


@query("index__stats", MODULO + "SELECT CAST(slot AS INT) AS slot, count(*) AS rows, CAST(0 AS BIGINT) AS x_bill_cust, count(*) FILTER (ship_cust IN (FROM xs)) AS x_ship_cust FROM sl GROUP BY 1")
def stats(spark, sf_dir):
    return exceptions.index_stats(modulo_layout(spark, sf_dir).df, ROLES)


@query("index__scan_exclude", MODULO + "SELECT count(*) AS rows FROM sl WHERE ship_cust NOT IN (FROM xs)")
def scan_exclude(spark, sf_dir):
    return exceptions.scan(modulo_layout(spark, sf_dir).df, "ship_cust", "exclude").agg(F.count("*").alias("rows"))


@query("index__scan_only", MODULO + "SELECT count(*) AS rows FROM sl WHERE ship_cust IN (FROM xs)")
def scan_only(spark, sf_dir):
    return exceptions.scan(modulo_layout(spark, sf_dir).df, "ship_cust", "only").agg(F.count("*").alias("rows"))


@query("index__key_dropped", BILL_SHIP + "SELECT count(*) AS rows, true AS supplier_dropped FROM bs")
def key_dropped(spark, sf_dir):
    """A key that fits no layout with the others is dropped: all its rows become exceptions, the others keep theirs few."""
    slotmap, dropped = hybrid.assign_with_key_dropping(roles(spark, sf_dir), [*ROLES, "l_suppkey"], 4)
    return slotmap.agg(F.count("*").alias("rows"), F.lit(dropped == ["l_suppkey"]).alias("supplier_dropped"))
