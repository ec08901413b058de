"""Baselines: sizes of their slots, and the plain plans."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import baselines
from ..sources import tables
from .inputs import ARRIVAL, BILL_SHIP, ROLES, SLOTS, by, modulo, quantity, roles
from .registry import add, query


def sizes_sql(slot: str, n: int = SLOTS) -> str:
    return BILL_SHIP + f"SELECT CAST(i AS INT) AS slot, count(s.slot) AS rows FROM range({n}) r(i) LEFT JOIN (SELECT {slot} AS slot FROM bs) s ON i = s.slot GROUP BY i"


@query("baseline__hash_sizes", sizes_sql("bill_cust % 8"))
def hash_sizes(spark, sf_dir):
    return measures.slot_sizes(baselines.layout_modulo(roles(spark, sf_dir), "bill_cust", SLOTS), SLOTS)


@query("baseline__spark_hash_keeps_values", BILL_SHIP + "SELECT count(DISTINCT bill_cust) AS values, CAST(0 AS BIGINT) AS spread, true AS filled FROM bs")
def spark_hash(spark, sf_dir):
    """Spark's own hash: each value in one slot, and every slot filled."""
    laid = baselines.layout_hash(roles(spark, sf_dir), "bill_cust", SLOTS)
    spans = measures.spans(laid, "bill_cust").agg(F.count("*").alias("values"), F.count_if(F.col("_lo") != F.col("_hi")).alias("spread"))
    return spans.crossJoin(laid.agg((F.count_distinct("slot") == SLOTS).alias("filled")))  # two single rows


@query("baseline__round_robin_sizes", sizes_sql("(row_number() OVER (ORDER BY l_orderkey, l_linenumber) - 1) % 8"))
def round_robin_sizes(spark, sf_dir):
    return measures.slot_sizes(baselines.layout_round_robin(roles(spark, sf_dir), SLOTS, ARRIVAL), SLOTS)


@query("baseline__range_sizes", sizes_sql("CASE WHEN bill_cust > 100 THEN 2 WHEN bill_cust > 50 THEN 1 ELSE 0 END", 3))
def range_sizes(spark, sf_dir):
    return measures.slot_sizes(baselines.layout_range(roles(spark, sf_dir), "bill_cust", 3, [50, 100]), 3)


@query("baseline__range_quantiles", BILL_SHIP + "SELECT count(*) AS rows, CAST(0 AS BIGINT) AS spread, true AS even FROM bs")
def range_quantiles(spark, sf_dir):
    """Cut points from the key's quantiles: values whole, slots within a quarter of a fair share."""
    laid = baselines.layout_range(roles(spark, sf_dir), "bill_cust", 4)
    spans = measures.spans(laid, "bill_cust").agg(F.sum("_rows").alias("rows"), F.count_if(F.col("_lo") != F.col("_hi")).alias("spread"))
    even = measures.slot_sizes(laid, 4).agg((4 * F.max("rows") <= 1.25 * F.sum("rows")).alias("even"))
    return spans.crossJoin(even)  # two single rows


@query("baseline__random_even", BILL_SHIP + "SELECT count(*) AS rows, CAST(8 AS BIGINT) AS slots, true AS even, true AS repeatable FROM bs")
def random_even(spark, sf_dir):
    """Random slots: all rows, about evenly, and the same again when computed again."""
    one = baselines.layout_random(roles(spark, sf_dir), SLOTS, "row_id")
    two = baselines.layout_random(roles(spark, sf_dir), SLOTS, "row_id").select("row_id", F.col("slot").alias("again"))
    same = one.join(two, "row_id").groupBy("slot").agg(F.count("*").alias("n"), F.count_if(F.col("slot") == F.col("again")).alias("same"))
    return same.agg(F.sum("n").alias("rows"), F.count("*").alias("slots"), (F.max("n") < 1.3 * F.min("n")).alias("even"), (F.sum("n") == F.sum("same")).alias("repeatable"))


@query("baseline__hier_sizes", sizes_sql("(bill_cust % 4) * 4 + ship_cust % 4", 16))
def hierarchical_sizes(spark, sf_dir):
    return measures.slot_sizes(baselines.layout_hierarchical(roles(spark, sf_dir), ROLES, [4, 4], modulo), 16)


def _hierarchical_view(level: int, key: str):
    def run(spark, sf_dir):
        return baselines.hierarchical_view(baselines.layout_hierarchical(roles(spark, sf_dir), ROLES, [4, 4], modulo), level, key, quantity())

    return run


for _level, _key in enumerate(ROLES, 1):
    add(f"baseline__hier_view_{_key}", _hierarchical_view(_level, _key), by(_key))


@query("baseline__subslots_packed", BILL_SHIP + """, t AS (SELECT (bill_cust % 4) * 4 + ship_cust % 4 AS sub, count(*) AS n FROM bs GROUP BY 1)
SELECT CAST(count(*) AS BIGINT) AS subslots, CAST(sum(n) AS BIGINT) AS rows, true AS within_bound FROM t""")
def packed_subslots(spark, sf_dir):
    """Longest first onto the lightest slot: the fullest slot holds at most 4/3 of the best possible."""
    sizes = {r.slot: r["count"] for r in baselines.layout_hierarchical(roles(spark, sf_dir), ROLES, [4, 4], modulo).groupBy("slot").count().collect()}
    place = baselines.pack_subslots(sizes, 4)
    loads = [sum(n for s, n in sizes.items() if place[s] == slot) for slot in range(4)]
    least = max(sum(loads) / 4, max(sizes.values()))
    return spark.createDataFrame([(len(place), sum(loads), max(loads) <= 4 / 3 * least)], "subslots long, rows long, within_bound boolean")


@query("baseline__plain_one_phase", by("ship_cust"))
def plain_one_phase(spark, sf_dir):
    return baselines.plain_one_phase(roles(spark, sf_dir), ["ship_cust"], quantity(), SLOTS)


@query("baseline__plain_two_phase", by("ship_cust"))
def plain_two_phase(spark, sf_dir):
    return baselines.plain_two_phase(roles(spark, sf_dir), ["ship_cust"], quantity())


@query("baseline__replicated", by("ship_cust"))
def replicated(spark, sf_dir):
    copies = baselines.layout_replicated(roles(spark, sf_dir), ROLES, SLOTS)
    return copies[baselines.pick_replica(copies, ["ship_cust"])].groupBy("ship_cust").agg(*quantity())


@query("baseline__plain_join", BILL_SHIP + "SELECT ship_cust, l_orderkey, l_linenumber, c_mktsegment FROM bs JOIN customer ON ship_cust = c_custkey")
def plain_join(spark, sf_dir):
    joined = baselines.plain_join(roles(spark, sf_dir), tables.read(spark, sf_dir, "customer"), F.col("ship_cust") == F.col("c_custkey"))
    return joined.select("ship_cust", "l_orderkey", "l_linenumber", "c_mktsegment")
