"""Joins of facts with dimensions and with each other over layouts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.exceptions import with_flags
from ..plans import rewrite
from ..plans.rewrite import LayoutFrame, write_layout
from ..sources import tables
from .inputs import BILL_SHIP, SLOTS, once, onepass_layout, onepass_rows
from .registry import add, query

COLUMNS = "bill_cust, ship_cust, l_orderkey, l_linenumber, l_partkey"
KINDS = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}


def customers(spark, sf_dir):
    return tables.read(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")


def dimension(spark, sf_dir) -> LayoutFrame:
    """Customers stored at the slots that their lines have."""
    def make():
        return write_layout(rewrite.derive_dimension_layout(customers(spark, sf_dir), "c_custkey", onepass_rows(spark, sf_dir), "ship_cust"))

    return once(spark, sf_dir, "customers", make)


def fact(spark, sf_dir) -> LayoutFrame:
    return onepass_layout(spark, sf_dir).select("l_orderkey", "l_linenumber", "l_partkey")


def _join(how: str):
    def run(spark, sf_dir):
        return rewrite.join_split(fact(spark, sf_dir), dimension(spark, sf_dir), "ship_cust", "c_custkey", how)

    return run


for _how, _word in KINDS.items():
    add(f"join_split__{_how}", _join(_how), BILL_SHIP + f"SELECT {COLUMNS}, c_custkey, c_mktsegment FROM bs {_word} customer ON ship_cust = c_custkey")
add("join_split__semi", _join("left_semi"), BILL_SHIP + f"SELECT {COLUMNS} FROM bs WHERE ship_cust IN (SELECT c_custkey FROM customer)")
add("join_split__anti", _join("left_anti"), BILL_SHIP + f"SELECT {COLUMNS} FROM bs WHERE ship_cust NOT IN (SELECT c_custkey FROM customer)")

#: The two-role table with NULL for every seventh part's shipping customer.
NULLS = BILL_SHIP + ", nb AS (SELECT bill_cust, CASE WHEN l_partkey % 7 = 0 THEN NULL ELSE ship_cust END AS ship_cust, l_orderkey, l_linenumber, l_partkey FROM bs)"


def null_fact(spark, sf_dir) -> LayoutFrame:
    def make():
        rows = onepass_rows(spark, sf_dir).df.drop("x_bill_cust", "x_ship_cust").withColumn("ship_cust", F.expr("CASE WHEN l_partkey % 7 = 0 THEN NULL ELSE ship_cust END"))
        return LayoutFrame(with_flags(rows, ["ship_cust"]), ["ship_cust"], SLOTS)

    return once(spark, sf_dir, "null roles", make)


def _null_join(how: str):
    def run(spark, sf_dir):
        frame = null_fact(spark, sf_dir)
        dim = rewrite.derive_dimension_layout(customers(spark, sf_dir), "c_custkey", frame, "ship_cust")
        return rewrite.join_split(frame.select("bill_cust", "l_orderkey", "l_linenumber", "l_partkey"), dim, "ship_cust", "c_custkey", how)

    return run


for _how, _word in KINDS.items():
    add(f"join_split__null_keys_{_how}", _null_join(_how), NULLS + f" SELECT {COLUMNS}, c_custkey, c_mktsegment FROM nb {_word} customer ON ship_cust = c_custkey")
add("join_split__null_keys_semi", _null_join("left_semi"), NULLS + f" SELECT {COLUMNS} FROM nb SEMI JOIN customer ON ship_cust = c_custkey")
add("join_split__null_keys_anti", _null_join("left_anti"), NULLS + f" SELECT {COLUMNS} FROM nb ANTI JOIN customer ON ship_cust = c_custkey")


@query("join_split__then_agg", BILL_SHIP + "SELECT c_mktsegment, count(*) AS n FROM bs JOIN customer ON ship_cust = c_custkey GROUP BY 1")
def then_aggregate(spark, sf_dir):
    joined = rewrite.join_split(fact(spark, sf_dir), dimension(spark, sf_dir), "ship_cust", "c_custkey")
    return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def _any_size(small: int):
    def run(spark, sf_dir):
        return rewrite.join_any(fact(spark, sf_dir), customers(spark, sf_dir), "ship_cust", "c_custkey", "left", small)

    return run


for _name, _bytes in (("small_side", 1 << 40), ("large_side", 0)):
    add(f"join_split__{_name}", _any_size(_bytes), BILL_SHIP + f"SELECT {COLUMNS}, c_custkey, c_mktsegment FROM bs LEFT JOIN customer ON ship_cust = c_custkey")


def orders_by_customer(spark, sf_dir) -> LayoutFrame:
    def make():
        rows = tables.read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").withColumn("slot", F.pmod(F.hash("o_custkey"), F.lit(SLOTS)).cast("int"))
        return LayoutFrame(with_flags(rows, ["o_custkey"]), ["o_custkey"], SLOTS)

    return once(spark, sf_dir, "orders by customer", make)


@query("join_split__fact_fact", BILL_SHIP + "SELECT ship_cust, o_custkey, l_orderkey, l_linenumber, l_partkey, o_orderkey FROM bs JOIN orders ON ship_cust = o_custkey")
def fact_fact(spark, sf_dir):
    joined = rewrite.join_fact_fact(onepass_rows(spark, sf_dir), orders_by_customer(spark, sf_dir), "ship_cust", "o_custkey")
    return joined.select("ship_cust", "o_custkey", "l_orderkey", "l_linenumber", "l_partkey", "o_orderkey")


@query("join_split__shared_dim", BILL_SHIP + "SELECT 'lines' AS fact, c_mktsegment, count(*) AS n FROM bs JOIN customer ON ship_cust = c_custkey GROUP BY 2 UNION ALL SELECT 'orders', c_mktsegment, count(*) FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 2")
def shared_dimension(spark, sf_dir):
    """Customers follow the lines; orders, which come second, repartition them."""
    owners, dim = rewrite.SharedDimensions(), dimension(spark, sf_dir)
    lines = owners.join("customer", dim, "lines", fact(spark, sf_dir), "ship_cust", "c_custkey")
    others = owners.join("customer", dim, "orders", orders_by_customer(spark, sf_dir), "o_custkey", "c_custkey")
    if owners.owner != {"customer": "lines"}:
        raise AssertionError(owners.owner)
    count = lambda d, name: d.groupBy(F.lit(name).alias("fact"), "c_mktsegment").agg(F.count("*").alias("n"))
    return count(lines, "lines").union(count(others, "orders"))
