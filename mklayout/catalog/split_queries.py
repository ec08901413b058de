"""Rewritten aggregates, windows and distinct operations over layouts stored by slot."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import measures
from ..plans import rewrite
from ..sources import tables
from .inputs import BILL_SHIP, ROLES, SLOTS, by, hybrid_layout, onepass_layout, orders_layout, quantity
from .registry import add, query


@query("flagship", "SELECT o_custkey, sum(l_quantity) AS qty, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def flagship(spark, sf_dir):
    """Quantity by customer over order lines laid out on order and customer together."""
    return rewrite.agg_split(orders_layout(spark, sf_dir), ["o_custkey"], quantity())


def _split(layout, group: list[str], phase: int = 2):
    def run(spark, sf_dir):
        return rewrite.agg_split(layout(spark, sf_dir), group, quantity(), phase)

    return run


add("agg_split__one_phase", _split(onepass_layout, ["ship_cust"], 1), by("ship_cust"))
add("agg_split__two_phase", _split(onepass_layout, ["ship_cust"]), by("ship_cust"))
add("agg_split__bill", _split(onepass_layout, ["bill_cust"]), by("bill_cust"))
add("agg_split__hybrid", _split(hybrid_layout, ["ship_cust"]), by("ship_cust"))
add("agg_split__multi_key", _split(onepass_layout, ROLES), by("bill_cust, ship_cust"))
add("agg_split__with_other", _split(onepass_layout, ["ship_cust", "l_linenumber"]), by("ship_cust, l_linenumber"))
add("agg_split__not_a_key", _split(onepass_layout, ["l_linenumber"]), by("l_linenumber"))


@query("agg_split__filtered", by("ship_cust", "WHERE l_linenumber <= 3 AND l_partkey IS NOT NULL"))
def filtered(spark, sf_dir):
    frame = onepass_layout(spark, sf_dir).where("l_linenumber <= 3").where("l_partkey is not null")
    return rewrite.agg_split(frame, ["ship_cust"], quantity())


@query("agg_split__projected", BILL_SHIP + "SELECT ship_cust, sum(l_quantity * 2) AS twice FROM bs GROUP BY 1")
def projected(spark, sf_dir):
    frame = onepass_layout(spark, sf_dir).withColumn("q2", F.col("l_quantity") * 2).select("q2")
    return rewrite.agg_split(frame, ["ship_cust"], [F.sum("q2").alias("twice")])


@query("agg_split__scope_narrow", by("ship_cust", "WHERE l_linenumber < 4"))
def scope_narrow(spark, sf_dir):
    """A step that only filters and projects runs on both halves."""
    return rewrite.agg_any(onepass_layout(spark, sf_dir), lambda d: d.where("l_linenumber < 4").drop("l_extendedprice"), ["ship_cust"], quantity())


@query("agg_split__scope_wide", BILL_SHIP + "SELECT ship_cust, sum(l_quantity) AS qty, count(*) AS n FROM bs JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey < 12 GROUP BY 1")
def scope_wide(spark, sf_dir):
    """A join below the aggregate is outside the rule: the aggregate above it gets the plain plan."""
    suppliers = tables.read(spark, sf_dir, "supplier").where("s_nationkey < 12").select("s_suppkey")
    return rewrite.agg_any(onepass_layout(spark, sf_dir), lambda d: d.join(suppliers, F.col("l_suppkey") == F.col("s_suppkey")), ["ship_cust"], quantity())


@query("agg_split__distinct", BILL_SHIP + "SELECT ship_cust, count(DISTINCT l_partkey) AS parts FROM bs GROUP BY 1")
def distinct_parts(spark, sf_dir):
    return rewrite.agg_split(onepass_layout(spark, sf_dir), ["ship_cust"], [F.count_distinct("l_partkey").alias("parts")])


@query("agg_split__avg", BILL_SHIP + "SELECT ship_cust, round(avg(l_quantity), 6) AS mean, min(l_partkey) AS low, max(l_partkey) AS high FROM bs GROUP BY 1")
def means(spark, sf_dir):
    aggs = [F.round(F.avg("l_quantity"), 6).alias("mean"), F.min("l_partkey").alias("low"), F.max("l_partkey").alias("high")]
    return rewrite.agg_split(onepass_layout(spark, sf_dir), ["ship_cust"], aggs)


@query("agg_split__stddev", BILL_SHIP + "SELECT ship_cust, round(coalesce(var_pop(l_quantity), 0), 4) AS spread FROM bs GROUP BY 1")
def variance(spark, sf_dir):
    return rewrite.agg_split(onepass_layout(spark, sf_dir), ["ship_cust"], [F.round(F.var_pop("l_quantity"), 4).alias("spread")])


@query("agg_split__explicit", BILL_SHIP + "SELECT ship_cust, sum(l_quantity) AS qty, count(*) AS n, round(avg(l_quantity), 6) AS mean FROM bs GROUP BY 1")
def explicit_states(spark, sf_dir):
    got = rewrite.agg_split_explicit(onepass_layout(spark, sf_dir), ["ship_cust"], {"qty": "l_quantity"}, means={"mean": "l_quantity"})
    return got.select("ship_cust", "qty", F.col("n").cast("long").alias("n"), F.round("mean", 6).alias("mean"))


@query("agg_split__explicit_plain", BILL_SHIP + "SELECT l_linenumber, sum(l_quantity) AS qty, count(*) AS n FROM bs GROUP BY 1")
def explicit_without_key(spark, sf_dir):
    return rewrite.agg_split_explicit(onepass_layout(spark, sf_dir), ["l_linenumber"], {"qty": "l_quantity"})


@query("agg_split__rollup", by("ROLLUP (bill_cust, ship_cust)").replace("SELECT ROLLUP (bill_cust, ship_cust)", "SELECT bill_cust, ship_cust"))
def rollup(spark, sf_dir):
    return rewrite.rollup_split(onepass_layout(spark, sf_dir), ROLES, quantity())


@query("agg_split__cube", by("CUBE (bill_cust, l_linenumber)").replace("SELECT CUBE (bill_cust, l_linenumber)", "SELECT bill_cust, l_linenumber"))
def cube(spark, sf_dir):
    return rewrite.cube_split(onepass_layout(spark, sf_dir), ["bill_cust", "l_linenumber"], quantity())


@query("agg_split__auto", by("ship_cust"))
def cheapest(spark, sf_dir):
    """The cheapest of four plans by the layout's own statistics."""
    return rewrite.agg_auto(onepass_layout(spark, sf_dir), ["ship_cust"], quantity())


@query("agg_split__sql", BILL_SHIP + "SELECT ship_cust, count(*) AS n FROM bs GROUP BY 1")
def as_sql(spark, sf_dir):
    got = spark.sql(rewrite.sql_split(onepass_layout(spark, sf_dir), ["ship_cust"], "count(*) AS n", "mklayout_split_view"))
    spark.catalog.dropTempView("mklayout_split_view")
    return got


#: Shares of exceptions, and columns whose values are the groups.
CASES = [(0.0, "l_suppkey"), (0.15, "l_suppkey"), (1.0, "l_suppkey"), (0.02, "l_orderkey"), (1.0, "l_orderkey")]
_CHOICE = f"""WITH s AS (SELECT count(*) AS n, count(DISTINCT l_suppkey) AS few, count(DISTINCT l_orderkey) AS many FROM lineitem),
 c AS (SELECT n, exc, CASE WHEN col = 'l_suppkey' THEN few ELSE many END AS groups FROM s, (VALUES {', '.join(map(str, CASES))}) t(exc, col)), m AS (SELECT exc, groups, unnest(['plain_one_phase', 'plain_two_phase', 'split_one_phase', 'split_two_phase']) AS plan,
 unnest([n * 40, least(n, 8 * groups) * 24, exc * n * 40 + 0.05 * n * 40, least(exc * n, 8 * exc * groups) * 24 + 0.05 * n * 40]) AS bytes FROM c)
SELECT CAST(exc AS DOUBLE) AS exc, groups, first(plan ORDER BY bytes, plan) AS plan FROM m GROUP BY 1, 2"""


@query("agg_split__choice", _CHOICE)
def choice(spark, sf_dir):
    """The cost rule on the lines' numbers of rows and groups: bytes moved or read again by each plan, the least of which is taken."""
    counts = tables.read(spark, sf_dir, "lineitem").agg(F.count("*").alias("n"), *[F.count_distinct(c).alias(c) for c in ("l_suppkey", "l_orderkey")]).first()
    rows = []
    for exc, column in CASES:
        groups = counts[column]
        costs = rewrite.choose_agg_plan(counts.n, 40, groups, 24, SLOTS, exc)
        rows.append((exc, groups, min(costs, key=lambda p: (costs[p], p))))
    return spark.createDataFrame(rows, "exc double, groups long, plan string")


LINE_ORDER = "(PARTITION BY ship_cust ORDER BY l_quantity DESC, l_orderkey, l_linenumber, l_partkey)"
LINE = "ship_cust, l_orderkey, l_linenumber, l_partkey"


def line_order():
    return [F.desc("l_quantity"), F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_partkey")]


@query("window_split__rank_lag", BILL_SHIP + f"SELECT {LINE}, CAST(row_number() OVER {LINE_ORDER} AS INT) AS place, lag(l_quantity) OVER {LINE_ORDER} AS before FROM bs")
def rank_and_lag(spark, sf_dir):
    columns = {"place": lambda w: F.row_number().over(w), "before": lambda w: F.lag("l_quantity").over(w)}
    got = rewrite.window_split(onepass_layout(spark, sf_dir), "ship_cust", line_order(), columns)
    return got.select(*LINE.split(", "), "place", "before")


@query("window_split__not_a_key", BILL_SHIP + "SELECT l_orderkey, l_linenumber, l_partkey, CAST(row_number() OVER (PARTITION BY l_partkey ORDER BY l_quantity DESC, l_orderkey, l_linenumber, l_suppkey, bill_cust) AS INT) AS place FROM bs")
def window_without_key(spark, sf_dir):
    order = [F.desc("l_quantity"), F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_suppkey"), F.col("bill_cust")]
    got = rewrite.window_split(onepass_layout(spark, sf_dir), "l_partkey", order, {"place": lambda w: F.row_number().over(w)})
    return got.select("l_orderkey", "l_linenumber", "l_partkey", "place")


@query("topk_split__three", BILL_SHIP + f"SELECT {LINE} FROM bs QUALIFY row_number() OVER {LINE_ORDER} <= 3")
def three_each(spark, sf_dir):
    return rewrite.topk_split(onepass_layout(spark, sf_dir), "ship_cust", line_order(), 3).select(*LINE.split(", "))


@query("dedup_split__pairs", BILL_SHIP + "SELECT DISTINCT ship_cust, bill_demo FROM bs")
def distinct_pairs(spark, sf_dir):
    return rewrite.distinct_split(onepass_layout(spark, sf_dir), ["ship_cust", "bill_demo"])


@query("plan__exchanges", "SELECT * FROM (VALUES ('aggregate', 0, 1, 1), ('window', 0, 1, 1), ('distinct', 0, 1, 1), ('join', 0, 2, 2)) t(operator, clean, split, plain)")
def exchanges(spark, sf_dir):
    """Shuffles over a layout stored by slot: none in the clean half, as many for the exceptions as the plain plan has for all rows."""
    from .join_queries import customers, dimension

    frame, dim, key = onepass_layout(spark, sf_dir), dimension(spark, sf_dir), "ship_cust"
    clean, _, _ = frame.halves([key])
    place = {"place": lambda w: F.row_number().over(w)}
    rank = F.row_number().over(Window.partitionBy("slot", key).orderBy(*line_order()))
    near = dim.part().where("not x_c_custkey").withColumnRenamed("slot", "dslot")
    joined = rewrite.join_split(frame, rewrite.replace(dim, df=dim.df.hint("merge")), key, "c_custkey")
    plans = {
        "aggregate": (clean.groupBy("slot", key).agg(*quantity()), rewrite.agg_split(frame, [key], quantity()), frame.df.groupBy(key).agg(*quantity())),
        "window": (clean.select("*", rank.alias("place")), rewrite.window_split(frame, key, line_order(), place), frame.df.select("*", F.row_number().over(Window.partitionBy(key).orderBy(*line_order())).alias("place"))),
        "distinct": (clean.select("slot", key, "bill_demo").distinct(), rewrite.distinct_split(frame, [key, "bill_demo"]), frame.df.select(key, "bill_demo").distinct()),
        "join": (clean.join(near.hint("merge"), (F.col("slot") == F.col("dslot")) & (F.col(key) == F.col("c_custkey"))), joined, frame.df.hint("merge").join(customers(spark, sf_dir), F.col(key) == F.col("c_custkey"))),
    }
    rows = [(name, *(measures.plan_exchanges(plan) for plan in three)) for name, three in plans.items()]
    return spark.createDataFrame(rows, "operator string, clean int, split int, plain int")
