"""Measures of layouts, keys and graphs."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import cuts, graphs
from ..sources import tables
from .inputs import BILL_SHIP, MODULO, ROLES, SLOTS, modulo, modulo_layout, onepass_layout, roles
from .registry import query

PAGES = "(SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(html, '<title>(.*?)</title>', 1) AS title FROM pages)"


def cramers_sql(src: str, a: str, b: str) -> str:
    return f"""SELECT '{a}' AS a, '{b}' AS b, round(coalesce(sqrt(greatest(0, phi) / nullif(least(r, c) - 1, 0)), 0), 6) AS v FROM
 (SELECT sum(1.0 * n_ab * n_ab / (n_a * n_b)) - 1 AS phi FROM (SELECT {a}, {b}, count(*)::DOUBLE n_ab FROM {src} GROUP BY 1, 2) x
  JOIN (SELECT {a} AS aa, count(*)::DOUBLE n_a FROM {src} GROUP BY 1) p ON {a} = aa JOIN (SELECT {b} AS bb, count(*)::DOUBLE n_b FROM {src} GROUP BY 1) q ON {b} = bb),
 (SELECT count(DISTINCT {a}) r, count(DISTINCT {b}) c FROM {src})"""


def rounded(df, column: str = "v"):
    return df.withColumn(column, F.round(column, 6))


@query("measure__imbalance_mod", BILL_SHIP + """, s AS (SELECT i, count(t.slot) AS rows FROM range(8) r(i) LEFT JOIN (SELECT bill_cust % 8 AS slot FROM bs) t ON i = t.slot GROUP BY i)
SELECT round(CASE WHEN min(rows) > 0 THEN max(rows) / min(rows) END, 9) AS alpha, round(max(rows) / min(rows) FILTER (rows > 0), 9) AS alpha_nonempty,
 count(*) FILTER (rows = 0) AS empty_slots, round(max(rows) / avg(rows), 9) AS load_factor FROM s""")
def imbalance(spark, sf_dir):
    got = measures.imbalance(modulo_layout(spark, sf_dir).df, SLOTS)
    return got.select(*[F.round(c, 9).alias(c) for c in ("alpha", "alpha_nonempty", "load_factor")], "empty_slots")


@query("measure__exceptions_mod", MODULO + "SELECT 'bill_cust' AS key, CAST(0 AS DOUBLE) AS percent UNION ALL SELECT 'ship_cust', round(100.0 * count(*) FILTER (ship_cust IN (FROM xs)) / count(*), 6) FROM sl")
def exception_rates(spark, sf_dir):
    return rounded(measures.exception_rates(modulo_layout(spark, sf_dir).df, ROLES), "percent")


@query("measure__cramers_roles", BILL_SHIP + cramers_sql("bs", "bill_cust", "ship_cust"))
def cramers_roles(spark, sf_dir):
    return rounded(measures.cramers_v(roles(spark, sf_dir), *ROLES))


@query("measure__cramers_events", cramers_sql("events", "user_id", "event_type"))
def cramers_events(spark, sf_dir):
    return rounded(measures.cramers_v(tables.events_keys(spark, sf_dir), "user_id", "event_type"))


@query("measure__cramers_pages", cramers_sql(PAGES, "host", "title"))
def cramers_pages(spark, sf_dir):
    return rounded(measures.cramers_v(tables.pages_keys(spark, sf_dir), "host", "title"))


@query("measure__cramers_matrix", BILL_SHIP + " UNION ALL ".join(f"(FROM ({cramers_sql('bs', a, b)}))" for a, b in (("bill_cust", "ship_cust"), ("bill_cust", "l_suppkey"), ("ship_cust", "l_suppkey"))))
def cramers_matrix(spark, sf_dir):
    return rounded(measures.cramers_matrix(roles(spark, sf_dir), [*ROLES, "l_suppkey"]))


@query("measure__profile_roles", BILL_SHIP + " UNION ALL ".join(f"SELECT '{k}' AS key, count(*) AS \"values\", max(n) AS largest, round(avg(n), 6) AS mean_degree FROM (SELECT count(*) n FROM bs GROUP BY {k})" for k in (*ROLES, "bill_demo")))
def profile(spark, sf_dir):
    return rounded(measures.key_profile(roles(spark, sf_dir), [*ROLES, "bill_demo"]), "mean_degree")


@query("measure__spread_roles", BILL_SHIP + "SELECT round(100.0 * count(*) FILTER (n = 1) / count(*), 6) AS in_one, round(100.0 * count(*) FILTER (n = 4) / count(*), 6) AS in_all FROM (SELECT ship_cust, count(DISTINCT bill_cust % 4) n FROM bs GROUP BY 1)")
def spread(spark, sf_dir):
    return rounded(rounded(measures.value_spread(roles(spark, sf_dir), *ROLES, 4, modulo), "in_one"), "in_all")


@query("measure__graph_size_row_edge", BILL_SHIP + "SELECT count(*) AS edges, (SELECT count(DISTINCT bill_cust) + count(DISTINCT ship_cust) FROM bs) AS vertices FROM (SELECT DISTINCT bill_cust, ship_cust FROM bs)")
def graph_size(spark, sf_dir):
    return measures.graph_size(graphs.row_edge_graph(roles(spark, sf_dir), ROLES, form="weighted"))


@query("measure__graph_bounds", BILL_SHIP + "SELECT count(*) AS row_vertex_v, count(*) * (count(*) - 1) AS row_vertex_e_max, count(DISTINCT bill_cust) + count(DISTINCT ship_cust) AS row_edge_v, count(*) AS row_edge_e FROM bs")
def graph_bounds(spark, sf_dir):
    n, a, b = roles(spark, sf_dir).agg(F.count("*"), F.count_distinct("bill_cust"), F.count_distinct("ship_cust")).first()
    bounds = measures.graph_bounds(n, [a, b])
    return spark.createDataFrame([bounds]).select("row_vertex_v", "row_vertex_e_max", "row_edge_v", "row_edge_e")


@query("measure__replication_factor", BILL_SHIP + """, e AS (SELECT DISTINCT bill_cust, ship_cust, (bill_cust + ship_cust) % 4 AS part FROM bs),
 c AS (SELECT DISTINCT 0 AS k, bill_cust AS v, part FROM e UNION ALL SELECT DISTINCT 1, ship_cust, part FROM e) SELECT round(count(*) / count(DISTINCT (k, v)), 6) AS replication FROM c""")
def replication_factor(spark, sf_dir):
    """Copies of vertices where the edge between two values lies in their sum modulo 4."""
    edges = roles(spark, sf_dir).select(F.col("bill_cust").alias("src"), (-F.col("ship_cust") - 1).alias("dst"), F.pmod(F.col("bill_cust") + F.col("ship_cust"), F.lit(4)).alias("part")).distinct()
    return rounded(measures.replication_factor(edges), "replication")


@query("measure__vertex_cuts_of_all_edges", BILL_SHIP + "SELECT cut, count(*) AS edges, true AS whole FROM (SELECT DISTINCT bill_cust, ship_cust FROM bs), (SELECT unnest(['degree', 'random']) AS cut) GROUP BY cut")
def vertex_cuts(spark, sf_dir):
    """Every edge gets one of the parts."""
    out = None
    for name in ("random", "degree"):
        edges = graphs.row_edge_graph(roles(spark, sf_dir), ROLES, form="weighted").select("src", "dst", "weight")
        parts = cuts.PARTITIONERS[name](edges, 4, 1)
        one = parts.agg(F.count("*").alias("edges"), (F.min("part") >= 0).alias("low"), (F.max("part") < 4).alias("high")).select(F.lit(name).alias("cut"), "edges", (F.col("low") & F.col("high")).alias("whole"))
        out = one if out is None else out.union(one)
    return out


@query("measure__subslots", " UNION ALL ".join(f"SELECT {k} AS keys, CAST(8 ^ {k} AS BIGINT) AS subslots, count(DISTINCT ({', '.join(f'{c} % 8' for c in ['l_partkey', 'l_suppkey', 'l_orderkey'][:k])})) AS filled FROM lineitem" for k in (1, 2, 3)))
def subslots(spark, sf_dir):
    """Sub-slots that keep eight cores busy on each of one to three columns of the lines, and how many of them have rows."""
    lines, out = tables.read(spark, sf_dir, "lineitem"), None
    for k in (1, 2, 3):
        cells = F.struct(*[F.pmod(c, F.lit(8)).alias(c) for c in ["l_partkey", "l_suppkey", "l_orderkey"][:k]])
        one = lines.agg(F.count_distinct(cells).alias("filled")).select(F.lit(k).alias("keys"), F.lit(measures.subslot_count(8, k)).cast("long").alias("subslots"), "filled")
        out = one if out is None else out.union(one)
    return out


@query("measure__responsibility_moves", BILL_SHIP + """, s AS (SELECT n, i, j FROM (SELECT unnest([2, 4, 8]) AS n), range(8) a(i), range(8) b(j)),
 r AS (SELECT n, count(*) FILTER ((bill_cust % 8) % n <> (ship_cust % 8) % n) AS rows_moved FROM bs, (SELECT unnest([2, 4, 8]) AS n) GROUP BY n)
SELECT s.n AS owners, count(*) FILTER (i % s.n <> j % s.n) / count(*) AS moved, any_value(rows_moved) AS rows_moved FROM s JOIN r ON s.n = r.n GROUP BY s.n""")
def responsibility_moves(spark, sf_dir):
    """Share of sub-slots, and rows of the two roles in them, whose owner changes with the query's key."""
    first, second = (F.pmod(k, F.lit(8)) for k in ROLES)
    rows = roles(spark, sf_dir).agg(*[F.count_if(F.pmod(first, F.lit(n)) != F.pmod(second, F.lit(n))).alias(f"r{n}") for n in (2, 4, 8)])
    return rows.select(F.explode(F.array(*[F.struct(F.lit(n).alias("owners"), F.lit(measures.responsibility_moves([8, 8], n)).alias("moved"), F.col(f"r{n}").alias("rows_moved")) for n in (2, 4, 8)])).alias("r")).select("r.*")


@query("measure__case_counters", BILL_SHIP + "SELECT count(*) AS rows, true AS grows FROM bs")
def case_counters(spark, sf_dir):
    """Every row is one of three cases; new combinations (case 1) come mostly in the first quarter of the rows."""
    from ..operators.onepass import assign_sequential, case_counts
    from .inputs import ARRIVAL

    rows = roles(spark, sf_dir)
    n = rows.count()
    counts = case_counts(assign_sequential(rows, ROLES, SLOTS, ARRIVAL), max(1, -(-n // 4)))
    first = F.sum(F.when((F.col("step") == 0) & (F.col("case") == 1), F.col("rows")).otherwise(0))
    later = F.sum(F.when((F.col("step") == 3) & (F.col("case") == 1), F.col("rows")).otherwise(0))
    return counts.agg(F.sum("rows").alias("rows"), (first >= later).alias("grows"))


@query("measure__shuffled_rows", """SELECT * FROM (VALUES ('split', true), ('plain', false)) t(plan, fewer)""")
def shuffled_rows(spark, sf_dir):
    """The split aggregate over a stored layout moves fewer rows than the plain one by rows."""
    from ..operators.baselines import plain_one_phase
    from ..plans.rewrite import agg_split
    from .inputs import quantity

    frame = onepass_layout(spark, sf_dir)
    split = measures.shuffled(agg_split(frame, ["ship_cust"], quantity(), 1))
    plain = measures.shuffled(plain_one_phase(frame.df, ["ship_cust"], quantity(), SLOTS))
    return spark.createDataFrame([("split", split["rows"] < plain["rows"]), ("plain", plain["rows"] < split["rows"])], "plan string, fewer boolean")
