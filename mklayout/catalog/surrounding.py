"""Operators that users of the methods need around them, over a layout where they can."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..plans import rewrite
from ..sources import tables
from .inputs import BILL_SHIP, MODULO, SLOTS, modulo_layout, onepass_layout
from .registry import query


@query("ops__asof_join", "SELECT e.event_id, max(p.ts) AS previous FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.ts < e.ts GROUP BY 1")
def asof_join(spark, sf_dir):
    """Each event's last event before it, without a join."""
    before = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    return tables.read(spark, sf_dir, "events").select("event_id", F.max("ts").over(before).alias("previous"))


@query("ops__range_join", "SELECT e.event_id, count(o.event_id) AS near FROM events e LEFT JOIN events o ON o.user_id = e.user_id AND o.event_id <> e.event_id AND o.ts BETWEEN e.ts - INTERVAL 1 HOUR AND e.ts + INTERVAL 1 HOUR GROUP BY 1")
def range_join(spark, sf_dir):
    """Events of the same user within an hour: rows dealt to hours, each met by its own and the next ones."""
    e = tables.read(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    hour = 3_600_000_000
    here = e.withColumn("cell", F.explode(F.array(*[(F.col("at") / hour).cast("long") + d for d in (-1, 0, 1)])))
    there = e.select(F.col("event_id").alias("other"), F.col("user_id").alias("u"), F.col("at").alias("then"), (F.col("at") / hour).cast("long").alias("cell2"))
    near = here.join(there, (F.col("cell") == F.col("cell2")) & (F.col("user_id") == F.col("u")) & (F.col("event_id") != F.col("other")) & (F.abs(F.col("at") - F.col("then")) <= hour))
    counts = near.groupBy("event_id").agg(F.count("*").alias("near"))
    return e.select("event_id").join(counts, "event_id", "left").fillna(0, ["near"])


@query("ops__pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type <> 'click') AS others FROM events GROUP BY 1")
def pivot(spark, sf_dir):
    kind = F.when(F.col("event_type") == "click", "clicks").otherwise("others")
    wide = tables.read(spark, sf_dir, "events").withColumn("kind", kind).groupBy("user_id").pivot("kind", ["clicks", "others"]).agg(F.count("event_id"))
    return wide.fillna(0)


@query("ops__json_key", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")
def json_key(spark, sf_dir):
    return tables.events_keys(spark, sf_dir).groupBy("k").agg(F.count("*").alias("n"))


@query("ops__theta_join", "SELECT r.r_name, count(*) AS n FROM region r JOIN nation n ON n.n_regionkey >= r.r_regionkey GROUP BY 1")
def theta_join(spark, sf_dir):
    regions = F.broadcast(tables.read(spark, sf_dir, "region"))  # five rows
    return tables.read(spark, sf_dir, "nation").join(regions, F.col("n_regionkey") >= F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"))


@query("ops__null_safe_join", "SELECT count(*) AS n FROM (SELECT nullif(o_custkey % 5, 0) AS k FROM orders) o JOIN (SELECT DISTINCT nullif(c_custkey % 5, 0) AS k FROM customer) c ON o.k IS NOT DISTINCT FROM c.k")
def null_safe_join(spark, sf_dir):
    o = tables.read(spark, sf_dir, "orders").select(F.expr("nullif(o_custkey % 5, 0)").alias("a"))
    c = tables.read(spark, sf_dir, "customer").select(F.expr("nullif(c_custkey % 5, 0)").alias("b")).distinct()
    return o.join(c, F.col("a").eqNullSafe(F.col("b"))).agg(F.count("*").alias("n"))


@query("ops__set_difference", "SELECT o_custkey AS k FROM orders EXCEPT SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")
def set_difference(spark, sf_dir):
    chosen = tables.read(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select("c_custkey")
    return tables.read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k")).subtract(chosen)


@query("ops__set_intersection_all", "SELECT l_suppkey AS k FROM lineitem WHERE l_linenumber = 1 INTERSECT ALL SELECT l_suppkey FROM lineitem WHERE l_linenumber = 2")
def intersection_all(spark, sf_dir):
    lines = tables.read(spark, sf_dir, "lineitem")
    pick = lambda n: lines.where(f"l_linenumber = {n}").select(F.col("l_suppkey").alias("k"))
    return pick(1).intersectAll(pick(2))


@query("ops__set_difference_all", "SELECT l_suppkey AS k FROM lineitem WHERE l_linenumber = 1 EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_linenumber = 2")
def difference_all(spark, sf_dir):
    lines = tables.read(spark, sf_dir, "lineitem")
    pick = lambda n: lines.where(f"l_linenumber = {n}").select(F.col("l_suppkey").alias("k"))
    return pick(1).exceptAll(pick(2))


@query("ops__outer_labels", "SELECT d.doc_id, l.toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def outer_labels(spark, sf_dir):
    return tables.documents_keys(spark, sf_dir).join(tables.read(spark, sf_dir, "labels"), "doc_id", "left").select("doc_id", "toxic")


@query("ops__running_total", "SELECT o_orderkey, round(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2)::DOUBLE AS total FROM orders")
def running_total(spark, sf_dir):
    upto = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    total = F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(upto).cast("double")
    return tables.read(spark, sf_dir, "orders").select("o_orderkey", total.alias("total"))


@query("ops__split_sliding_sum", BILL_SHIP + "SELECT ship_cust, l_orderkey, l_linenumber, l_partkey, sum(l_quantity) OVER (PARTITION BY ship_cust ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last_three FROM bs")
def sliding_sum(spark, sf_dir):
    """A sliding frame over a layout key."""
    order = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    got = rewrite.window_split(onepass_layout(spark, sf_dir), "ship_cust", order, {"last_three": lambda w: F.sum("l_quantity").over(w.rowsBetween(-2, 0))})
    return got.select("ship_cust", "l_orderkey", "l_linenumber", "l_partkey", "last_three")


@query("ops__split_many_aggregates", BILL_SHIP + "SELECT ship_cust, count(*) FILTER (l_quantity > 25) AS large, max_by(l_partkey, l_quantity * 1000000 + l_partkey) AS top_part, count(DISTINCT l_suppkey) AS suppliers, max(l_orderkey) AS last_order FROM bs WHERE l_partkey IS NOT NULL AND l_linenumber IN (1, 2, 3) GROUP BY 1")
def many_aggregates(spark, sf_dir):
    """Filters and projections pushed to both halves below filtered, ordered and distinct aggregates."""
    frame = onepass_layout(spark, sf_dir).where("l_partkey is not null").where(F.col("l_linenumber").isin(1, 2, 3))
    top = F.max_by("l_partkey", F.col("l_quantity") * 1000000 + F.col("l_partkey"))
    aggs = [F.count_if(F.col("l_quantity") > 25).alias("large"), top.alias("top_part"), F.count_distinct("l_suppkey").alias("suppliers"), F.max("l_orderkey").alias("last_order")]
    return rewrite.agg_split(frame, ["ship_cust"], aggs)


@query("ops__top_orders", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def top_orders(spark, sf_dir):
    """A top-k report."""
    return tables.read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("ops__slot_gini", MODULO + ", s AS (SELECT slot % 2 AS half, slot, count(*)::DOUBLE AS n FROM sl GROUP BY 1, 2), r AS (SELECT half, n, row_number() OVER (PARTITION BY half ORDER BY n) AS i, count(*) OVER (PARTITION BY half) AS k FROM s) SELECT CAST(half AS INT) AS half, round(2 * sum(i * n) / (any_value(k) * sum(n)) - (any_value(k) + 1) / any_value(k), 9) AS gini FROM r GROUP BY half")
def slot_gini(spark, sf_dir):
    """Unevenness of slot loads as a grouped aggregate of one's own."""
    @F.pandas_udf("double")
    def gini(n: pd.Series) -> float:
        x = sorted(n)
        k, total = len(x), sum(x)
        return 2 * sum((i + 1) * v for i, v in enumerate(x)) / (k * total) - (k + 1) / k

    loads = modulo_layout(spark, sf_dir).df.groupBy("slot").agg(F.count("*").cast("double").alias("n"))
    return loads.groupBy((F.col("slot") % 2).cast("int").alias("half")).agg(F.round(gini("n"), 9).alias("gini"))


@query("ops__key_pairs", "SELECT a, b, count(*) AS n FROM (SELECT unnest(['c_nationkey', 'c_nationkey', 'c_mktsegment']) AS a, unnest(['c_mktsegment', 'c_custkey', 'c_custkey']) AS b FROM customer) GROUP BY 1, 2")
def key_pairs(spark, sf_dir):
    """Pairs of a row's columns from a table function over the row, names and values."""
    from itertools import combinations

    from pyspark.sql.functions import udtf

    @udtf(returnType="a string, b string")
    class Pairs:
        def eval(self, row):  # noqa: A003
            yield from combinations(row.asDict(), 2)

    spark.udtf.register("mklayout_key_pairs", Pairs)
    tables.read(spark, sf_dir, "customer").createOrReplaceTempView("mklayout_customers")
    rows = spark.sql("SELECT p.a, p.b FROM mklayout_customers, LATERAL mklayout_key_pairs(struct(c_nationkey, c_mktsegment, c_custkey)) p")
    out = rows.groupBy("a", "b").agg(F.count("*").alias("n"))
    spark.catalog.dropTempView("mklayout_customers")
    return out


@query("ops__slots_as_folders", MODULO + "SELECT CAST(slot AS INT) AS slot, count(*) AS rows FROM sl WHERE slot IN (1, 5) GROUP BY 1")
def slots_as_folders(spark, sf_dir):
    """A layout written with a folder for each slot: a search for slots reads their folders only."""
    import uuid

    from ..session import work_dir

    where = f"{work_dir(spark)}/folders-{uuid.uuid4().hex}"
    modulo_layout(spark, sf_dir).df.repartition(SLOTS, "slot").write.partitionBy("slot").parquet(where)
    return spark.read.parquet(where).where("slot in (1, 5)").groupBy(F.col("slot").cast("int").alias("slot")).agg(F.count("*").alias("rows"))
