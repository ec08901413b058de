"""Search for good key sets."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from ..functions import measures
from ..plans import candidates
from ..sources import tables
from .inputs import BILL_SHIP, orders_layout, roles
from .measure_queries import cramers_sql
from .registry import query

SOME = ["bill_cust", "ship_cust", "bill_demo", "l_suppkey"]


_TRIO = ["bill_cust", "ship_cust", "l_orderkey"]


@query("search__pairs", BILL_SHIP + " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, count(DISTINCT ({a}, {b})) AS combinations FROM bs" for a, b in combinations(_TRIO, 2)))
def pairs(spark, sf_dir):
    """The pairs to search, with their numbers of combinations."""
    found = candidates.enumerate_keys(_TRIO, (2,))
    one = roles(spark, sf_dir).agg(*[F.count_distinct(F.struct(*p)).alias("-".join(p)) for p in found])
    return one.select(F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(f"{a}-{b}").alias("combinations")) for a, b in found])).alias("r")).select("r.*")


_COLUMNS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate", "o_custkey", "o_orderdate"]


@query("search__all_sets", "WITH c AS (SELECT " + " + ".join(f"CAST(min({c}) <> max({c}) AS INT)" for c in _COLUMNS) + " AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey) SELECT 2 AS size, CAST(n * (n - 1) / 2 AS INT) AS sets FROM c UNION ALL SELECT 3, CAST(n * (n - 1) * (n - 2) / 6 AS INT) FROM c")
def all_sets(spark, sf_dir):
    """Pairs and triples of those of thirteen columns of orders and lines that have more than one value."""
    lines = tables.read(spark, sf_dir, "lineitem").join(tables.read(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    vary = lines.agg(*[(F.min(c) != F.max(c)).alias(c) for c in _COLUMNS]).first()
    columns = [c for c in _COLUMNS if vary[c]]
    return spark.createDataFrame([(n, len(candidates.enumerate_keys(columns, (n,)))) for n in (2, 3)], "size int, sets int")


@query("search__correlated", BILL_SHIP + "SELECT a, b FROM (" + " UNION ALL ".join(cramers_sql("bs", a, b) for a, b in combinations(SOME, 2)) + ") WHERE v > 0.9")
def correlated(spark, sf_dir):
    return candidates.correlated_pairs(roles(spark, sf_dir), SOME).select("a", "b")


@query("search__apriori", "SELECT 'l_orderkey,o_custkey' AS keys, true AS good")
def apriori(spark, sf_dir):
    """Order and customer are the only good set among four columns: names and segments spoil every other."""
    columns = ["l_orderkey", "o_custkey", "n_name", "c_mktsegment"]
    good = candidates.search_keys(orders_layout(spark, sf_dir).df.select("row_id", *columns), columns, 4)
    return spark.createDataFrame([(",".join(k), candidates.is_good(q)) for k, q in good.items()], "keys string, good boolean")


#: Layouts of orders: slots, the slot of a row, and the key.
_LAID = {"even": (4, "o_orderkey % 4", "o_orderkey"), "uneven": (4, "least(o_orderkey % 5, 3)", "o_orderkey"), "exceptions": (4, "o_orderkey % 4", "o_custkey"), "empty slot": (4, "o_orderkey % 3", "o_orderkey")}


@query("search__acceptance", " UNION ALL ".join(f"""SELECT '{name}' AS layout, coalesce(a <= 1.1 AND e <= 20, false) AS good FROM (SELECT (SELECT CASE WHEN count(*) = {m} THEN max(n) / min(n) END FROM (SELECT count(*) n FROM orders GROUP BY {slot})) AS a,
 (SELECT 100 * coalesce(sum(n) FILTER (lo <> hi), 0) / sum(n) FROM (SELECT min({slot}) lo, max({slot}) hi, count(*) n FROM orders GROUP BY {k})) AS e)""" for name, (m, slot, k) in _LAID.items()))
def acceptance(spark, sf_dir):
    """The rule for four layouts of orders: good if even and without exceptions, bad if uneven, with many exceptions, or with an empty slot."""
    orders, out = tables.read(spark, sf_dir, "orders"), []
    for name, (m, slot, k) in _LAID.items():
        q = measures.assigned_quality(orders.select(F.col(k).alias("t0"), F.expr(slot).alias("slot")), 1, m)
        out.append((name, candidates.is_good({"alpha": q["alpha"], "exc": {k: q["exc"][0]}})))
    return spark.createDataFrame(out, "layout string, good boolean")


@query("search__advice", "SELECT * FROM (VALUES ('l_orderkey,o_custkey', 'use'), ('n_name,c_mktsegment', 'avoid: few values in c_mktsegment, n_name')) t(keys, advice)")
def advice(spark, sf_dir):
    rows = orders_layout(spark, sf_dir).df
    sets = [["l_orderkey", "o_custkey"], ["n_name", "c_mktsegment"]]
    return spark.createDataFrame([(",".join(k), candidates.advise(rows.select("row_id", *k), k, 4)) for k in sets], "keys string, advice string")
