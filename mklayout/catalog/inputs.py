"""Inputs and layouts that several queries share, made once for each application and folder; SQL for the same inputs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, exceptions, hybrid, onepass
from ..operators.backmap import apply_layout
from ..plans.rewrite import LayoutFrame, write_layout
from ..session import staged, with_row_id
from ..sources import tables

SLOTS = 8
ROLES = ["bill_cust", "ship_cust"]
ARRIVAL = ["l_orderkey", "l_linenumber"]
_held: dict[tuple, object] = {}

#: The two-role table of sources.tables.bill_ship, in SQL.
BILL_SHIP = """WITH bs AS (SELECT o_custkey AS bill_cust, CASE WHEN (l_orderkey * 7919) % 1000 < 50 THEN (o_custkey * 31 + l_orderkey * 17) % (SELECT count(*) FROM customer) ELSE o_custkey END AS ship_cust,
 CAST(floor(o_custkey / 5) AS BIGINT) AS bill_demo, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
"""
#: That table laid out by bill_cust modulo 8, and the exception values of ship_cust.
MODULO = BILL_SHIP + """, sl AS (SELECT *, bill_cust % 8 AS slot FROM bs), xs AS (SELECT ship_cust AS v FROM sl GROUP BY 1 HAVING min(slot) <> max(slot))
"""


def once(spark: SparkSession, sf_dir: str, name: str, make):
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _held:
        _held[key] = make()
    return _held[key]


def modulo(key: str, n: int) -> Column:
    """A hash that any SQL system computes alike."""
    return F.pmod(F.col(key), F.lit(n))


def quantity() -> list[Column]:
    return [F.sum("l_quantity").alias("qty"), F.count("*").alias("n")]


def by(keys: str, where: str = "") -> str:
    """SQL of the quantities of the two-role table by some of its columns."""
    return BILL_SHIP + f"SELECT {keys}, sum(l_quantity) AS qty, count(*) AS n FROM bs {where} GROUP BY {keys}"


def roles(spark, sf_dir) -> DataFrame:
    return once(spark, sf_dir, "roles", lambda: with_row_id(tables.bill_ship(spark, sf_dir), ARRIVAL))


def modulo_layout(spark, sf_dir) -> LayoutFrame:
    """Slots by bill_cust modulo SLOTS, with flags; not stored by slot."""
    def make():
        laid = baselines.layout_modulo(roles(spark, sf_dir), "bill_cust", SLOTS)
        return LayoutFrame(staged(exceptions.with_flags(laid, ROLES)), ROLES, SLOTS)

    return once(spark, sf_dir, "modulo", make)


def placed(rows: DataFrame, slotmap: DataFrame, keys: list[str], slots: int = SLOTS) -> LayoutFrame:
    return LayoutFrame(staged(exceptions.with_flags(apply_layout(rows, slotmap), keys)), keys, slots)


def onepass_rows(spark, sf_dir) -> LayoutFrame:
    """The one-pass layout on both roles, slots 0 to SLOTS - 1; not stored by slot."""
    def make():
        rows = roles(spark, sf_dir)
        return placed(rows, onepass.assign_sequential(rows, ROLES, SLOTS, ARRIVAL), ROLES)

    return once(spark, sf_dir, "onepass rows", make)


def onepass_layout(spark, sf_dir) -> LayoutFrame:
    """The same, stored as a table with a bucket for each slot."""
    return once(spark, sf_dir, "onepass", lambda: write_layout(onepass_rows(spark, sf_dir)))


def hybrid_layout(spark, sf_dir) -> LayoutFrame:
    def make():
        rows = roles(spark, sf_dir)
        return write_layout(placed(rows, hybrid.assign_hybrid(rows, ROLES, SLOTS), ROLES))

    return once(spark, sf_dir, "hybrid", make)


def orders_layout(spark, sf_dir) -> LayoutFrame:
    """Order lines stored by slots that are local on order and customer."""
    keys = ["l_orderkey", "o_custkey"]

    def make():
        rows = tables.order_lines(spark, sf_dir).select(*keys, "l_linenumber", "l_quantity", "n_name", "c_mktsegment")
        rows = with_row_id(rows, ARRIVAL)
        return write_layout(placed(rows, hybrid.assign_hybrid(rows, keys, SLOTS), keys))

    return once(spark, sf_dir, "orders", make)
