"""Inserts, modifications and deletes, and what they cost a layout."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import maintain, onepass
from ..operators.maintain import state_of
from ..plans import rewrite
from ..plans.rewrite import LayoutFrame
from ..sources import tables
from .inputs import ARRIVAL, BILL_SHIP, MODULO, ROLES, SLOTS, by, modulo_layout, onepass_rows, once, placed, quantity, roles
from .registry import query

#: A tenth of the lines for each remainder.
TENTH = "(l_orderkey * 31 + l_linenumber) % 10"


def base(spark, sf_dir) -> LayoutFrame:
    """Nine tenths of the lines, assigned in batches, with the state that they leave."""
    def make():
        rows = roles(spark, sf_dir).where(f"{TENTH} <> 0")
        slotmap, state = onepass.assign_locked(rows, ROLES, SLOTS, ARRIVAL, batches=2)
        frame = placed(rows, slotmap.drop("case"), ROLES)
        frame.state = state
        return frame

    return once(spark, sf_dir, "nine tenths", make)


def delta(spark, sf_dir):
    return roles(spark, sf_dir).where(f"{TENTH} = 0")


@query("update__insert_then_agg", by("ship_cust"))
def insert(spark, sf_dir):
    return rewrite.agg_split(maintain.insert_rows(base(spark, sf_dir), delta(spark, sf_dir)), ["ship_cust"], quantity())


@query("update__insert_as_one_load", BILL_SHIP + "SELECT count(*) AS rows, CAST(0 AS BIGINT) AS elsewhere, CAST(0 AS BIGINT) AS faults FROM bs")
def insert_as_one_load(spark, sf_dir):
    """Rows inserted from the saved state get the slots that one load of all rows in that order gives, and flags that hold."""
    after = maintain.insert_rows(base(spark, sf_dir), delta(spark, sf_dir))
    rows = roles(spark, sf_dir).withColumn("late", F.expr(f"{TENTH} = 0"))
    # the base in order of arrival, then the rest by row id: as base() and insert_rows() read them
    order = ["late", "first", "second"]
    rows = rows.withColumn("first", F.when(F.col("late"), F.col("row_id")).otherwise(F.col("l_orderkey"))).withColumn("second", F.when(F.col("late"), 0).otherwise(F.col("l_linenumber")))
    whole = onepass.assign_sequential(rows, ROLES, SLOTS, order).select(F.col("row_id").alias("r"), F.col("slot").alias("one"))
    both = after.df.join(whole, F.col("row_id") == F.col("r")).agg(F.count("*").alias("rows"), F.count_if(F.col("slot") != F.col("one")).alias("elsewhere"))
    faults = measures.check_relaxed_locality(after.df, ROLES).agg(F.sum("violating_values").alias("faults"))
    return both.crossJoin(faults)  # two single rows


@query("update__insert_into_given", by("bill_cust"))
def insert_into_given(spark, sf_dir):
    """Without a saved state, the layout's own values stand for it."""
    frame = base(spark, sf_dir)
    bare = LayoutFrame(frame.df, frame.keys, frame.slots)
    return rewrite.agg_split(maintain.insert_rows(bare, delta(spark, sf_dir)), ["bill_cust"], quantity())


@query("update__state_of_layout", MODULO + "SELECT count(*) AS entries, count(*) FILTER (lo <> hi) AS marked FROM (SELECT min(slot) lo, max(slot) hi FROM sl GROUP BY bill_cust UNION ALL SELECT min(slot), max(slot) FROM sl GROUP BY ship_cust)")
def state_of_layout(spark, sf_dir):
    return state_of(modulo_layout(spark, sf_dir)).latest().agg(F.count("*").alias("entries"), F.count_if(F.col("slot") == onepass.MARK).alias("marked"))


@query("update__refresh_pruned", by("ship_cust"))
def refresh_pruned(spark, sf_dir):
    """Rows appended as they come, flags refreshed from the slots that can hold their values."""
    frame = base(spark, sf_dir)
    late = delta(spark, sf_dir).withColumn("slot", F.pmod("l_suppkey", F.lit(SLOTS)).cast("int"))
    for k in ROLES:
        late = late.withColumn(f"x_{k}", F.lit(False))
    whole = frame.df.unionByName(late.select(frame.df.columns))
    zones = maintain.zone_map(whole, ROLES)
    return rewrite.agg_split(maintain.refresh_exceptions(frame, whole, late, zones), ["ship_cust"], quantity())


@query("update__delete_then_agg", by("ship_cust", f"WHERE {TENTH} <> 2"))
def delete(spark, sf_dir):
    gone = roles(spark, sf_dir).where(f"{TENTH} = 2").select("row_id")
    return rewrite.agg_split(maintain.delete_rows(onepass_rows(spark, sf_dir), gone), ["ship_cust"], quantity())


@query("update__delete_shrinks", by("ship_cust", f"WHERE {TENTH} <> 2"))
def delete_shrinks(spark, sf_dir):
    gone = roles(spark, sf_dir).where(f"{TENTH} = 2").select("row_id")
    return rewrite.agg_split(maintain.delete_rows(onepass_rows(spark, sf_dir), gone, shrink=True), ["ship_cust"], quantity())


@query("update__modify_then_agg", BILL_SHIP + f", m AS (SELECT CASE WHEN {TENTH} = 1 THEN ship_cust + 1 ELSE ship_cust END AS ship_cust, l_quantity FROM bs) SELECT ship_cust, sum(l_quantity) AS qty, count(*) AS n FROM m GROUP BY 1")
def modify(spark, sf_dir):
    changed = roles(spark, sf_dir).where(f"{TENTH} = 1").withColumn("ship_cust", F.col("ship_cust") + 1)
    return rewrite.agg_split(maintain.modify_rows(onepass_rows(spark, sf_dir), changed), ["ship_cust"], quantity())


@query("update__zone_map", MODULO + "SELECT CAST(slot AS INT) AS slot, min(bill_cust) AS lo_bill_cust, max(bill_cust) AS hi_bill_cust FROM sl GROUP BY 1")
def zone_map(spark, sf_dir):
    return maintain.zone_map(modulo_layout(spark, sf_dir).df, ["bill_cust"])


@query("update__prune_slots", BILL_SHIP + "SELECT CAST(slot AS INT) AS slot FROM (SELECT bill_cust // 40 AS slot, min(bill_cust) lo, max(bill_cust) hi FROM bs GROUP BY 1) WHERE 41 BETWEEN lo AND hi OR 95 BETWEEN lo AND hi")
def prune(spark, sf_dir):
    """Slots in ranges of the key: a search for two values reads the slots whose ranges hold them."""
    laid = roles(spark, sf_dir).withColumn("slot", F.expr("cast(bill_cust div 40 as int)"))
    wanted = spark.createDataFrame([(41,), (95,)], "bill_cust long")
    return spark.createDataFrame([(s,) for s in maintain.prune_slots(maintain.zone_map(laid, ["bill_cust"]), "bill_cust", wanted)], "slot int")


_LATER = [3, 5, 7]


@query("update__rebuild_rule", "WITH r AS (SELECT 100 * avg(CAST(l_linenumber <= 1 AS INT)) AS before, " + ", ".join(f"100 * avg(CAST(l_linenumber <= {n} AS INT)) AS r{n}" for n in _LATER) + " FROM lineitem) " + " UNION ALL ".join(f"SELECT {n} AS step, r{n} > 30 OR r{n} > 1.5 * greatest(before, 1) AS rebuild FROM r" for n in _LATER) + " UNION ALL SELECT 1, before > 30 FROM r UNION ALL SELECT 0, count(*) FILTER (l_linenumber <= 0) > 0 FROM lineitem")
def rebuild_rule(spark, sf_dir):
    """The rule on rates that grow from those of the first lines of orders to those of all up to a number; before any there is no history."""
    lines = tables.read(spark, sf_dir, "lineitem")
    r = lines.agg(*[(100 * F.avg((F.col("l_linenumber") <= n).cast("int"))).alias(f"r{n}") for n in (0, 1, *_LATER)]).first()
    histories = {0: [r.r0] if r.r0 else [], 1: [r.r1]} | {n: [r.r1, r[f"r{n}"]] for n in _LATER}
    return spark.createDataFrame([(n, maintain.should_rebuild(h)) for n, h in histories.items()], "step int, rebuild boolean")


@query("update__rates_as_rows_come", BILL_SHIP + "SELECT count(*) AS rows, true AS within FROM bs")
def monitored(spark, sf_dir):
    """Exception rates before and after an insert, and whether the rule asks for a new layout."""
    before = base(spark, sf_dir)
    after = maintain.insert_rows(before, delta(spark, sf_dir))
    rates = [max(r.percent for r in measures.exception_rates(f.df, ROLES).collect()) for f in (before, after)]
    return after.df.agg(F.count("*").alias("rows")).withColumn("within", F.lit(not maintain.should_rebuild(rates)))
