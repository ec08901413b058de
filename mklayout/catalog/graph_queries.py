"""Graphs of tables, their components, partitions and what comes back to rows.

Graphs on rows are over orders, whose values have few rows each.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import backmap, components, graphs, hybrid
from ..operators.exceptions import with_flags
from ..session import with_row_id
from ..sources import tables
from .inputs import ARRIVAL, BILL_SHIP, ROLES, roles
from .registry import add, query

ORDERS = "(SELECT o_orderkey AS row_id, o_custkey, CAST(o_orderdate AS DATE) AS o_orderdate FROM orders)"
ORDER_KEYS = ["o_custkey", "o_orderdate"]


def orders(spark, sf_dir):
    return tables.read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("row_id"), "o_custkey", F.to_date("o_orderdate").alias("o_orderdate"))


def pairs_sql(key: str) -> str:
    return f"FROM {ORDERS} a JOIN {ORDERS} b ON a.{key} = b.{key} AND a.row_id < b.row_id"


@query("graph__row_vertex_multi", f"SELECT a.row_id AS src, b.row_id AS dst, 0 AS key_idx {pairs_sql('o_custkey')} UNION ALL SELECT a.row_id, b.row_id, 1 {pairs_sql('o_orderdate')}")
def row_vertex(spark, sf_dir):
    return graphs.row_vertex_graph(orders(spark, sf_dir), ORDER_KEYS)


@query("graph__row_vertex_weighted", f"SELECT src, dst, count(*) AS weight FROM (SELECT a.row_id AS src, b.row_id AS dst {pairs_sql('o_custkey')} UNION ALL SELECT a.row_id, b.row_id {pairs_sql('o_orderdate')}) GROUP BY 1, 2")
def row_vertex_weighted(spark, sf_dir):
    return graphs.row_vertex_graph(orders(spark, sf_dir), ORDER_KEYS, form="weighted")


@query("graph__row_vertex_distinct", """WITH c AS (SELECT DISTINCT l_suppkey, l_partkey % 50 AS part FROM lineitem)
SELECT (SELECT CAST(sum(f * (f - 1) / 2) AS BIGINT) FROM (SELECT count(*) f FROM c GROUP BY l_suppkey)) + (SELECT CAST(sum(f * (f - 1) / 2) AS BIGINT) FROM (SELECT count(*) f FROM c GROUP BY part)) AS edges""")
def row_vertex_distinct(spark, sf_dir):
    """Key combinations as vertices: many rows with few combinations. The graph is kept as cliques, whose edges are counted, not made."""
    rows = with_row_id(tables.read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey", (F.col("l_partkey") % 50).alias("part")))
    return graphs.edge_count(graphs.row_vertex_cliques(rows, ["l_suppkey", "part"], form="distinct"))


@query("graph__row_vertex_path_size", f"SELECT (SELECT count(*) - count(DISTINCT o_custkey) FROM {ORDERS}) + (SELECT count(*) - count(DISTINCT o_orderdate) FROM {ORDERS}) AS edges")
def row_vertex_path(spark, sf_dir):
    return graphs.row_vertex_graph(orders(spark, sf_dir), ORDER_KEYS, form="path").agg(F.count("*").alias("edges"))


@query("graph__row_vertex_bound", "SELECT CAST(sum(f * (f - 1) / 2) AS BIGINT) AS edges, true AS refused FROM (SELECT count(*) f FROM lineitem GROUP BY l_returnflag UNION ALL SELECT count(*) FROM lineitem GROUP BY l_linestatus)")
def row_vertex_refused(spark, sf_dir):
    """Columns of few values give more edges between rows than any memory: the size is counted first, and refused."""
    rows = with_row_id(tables.read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus"), ARRIVAL)
    keys = ["l_returnflag", "l_linestatus"]
    bound, refused = graphs.row_vertex_bound(rows, keys), False
    try:
        graphs.row_vertex_graph(rows, keys, limit=bound - 1)
    except MemoryError:
        refused = True
    return spark.createDataFrame([(bound, refused)], "edges long, refused boolean")


@query("graph__row_edge_weighted", BILL_SHIP + "SELECT n AS weight, count(*) AS pairs FROM (SELECT bill_cust, ship_cust, count(*) n FROM bs GROUP BY 1, 2) GROUP BY 1")
def row_edge_weighted(spark, sf_dir):
    return graphs.row_edge_graph(roles(spark, sf_dir), ROLES, form="weighted").groupBy("weight").agg(F.count("*").alias("pairs"))


@query("graph__row_edge_multi", BILL_SHIP + "SELECT pair, count(*) AS edges FROM bs, (SELECT unnest(['0-1', '0-2', '1-2']) AS pair) GROUP BY 1")
def row_edge_multi(spark, sf_dir):
    return graphs.row_edge_graph(roles(spark, sf_dir), [*ROLES, "bill_demo"]).groupBy("pair").agg(F.count("*").alias("edges"))


@query("graph__null_links_nothing", "SELECT count(*) AS edges FROM orders WHERE o_custkey % 10 <> 0")
def null_links_nothing(spark, sf_dir):
    rows = orders(spark, sf_dir).withColumn("o_custkey", F.expr("nullif(o_custkey, o_custkey div 10 * 10)"))
    return graphs.row_edge_graph(rows, ORDER_KEYS).agg(F.count("*").alias("edges"))


def _dictionary(how: str):
    def run(spark, sf_dir):
        return graphs.vertex_dictionary(roles(spark, sf_dir), ROLES, how).agg(F.count_distinct("vid").alias("vertices"))

    return run


for _how in ("hash", "dense", "offset"):
    add(f"graph__dictionary_{_how}", _dictionary(_how), BILL_SHIP + "SELECT count(DISTINCT bill_cust) + count(DISTINCT ship_cust) AS vertices FROM bs")


_CUT = "SELECT count(*) FILTER (o_custkey % 4 <> o_orderkey % 4) AS cut_rows, count(DISTINCT o_custkey) FILTER (o_custkey % 4 <> o_orderkey % 4) AS cut_values FROM orders"


@query("graph__scopes", f"SELECT graph, cut, scope, CASE WHEN scope = 'shared' THEN cut_rows ELSE cut_values END AS size FROM ({_CUT}), (VALUES ('row_edge', 'edge', 'shared'), ('row_edge', 'vertex', 'per_key'), ('row_vertex', 'edge', 'per_key'), ('row_vertex', 'vertex', 'shared')) t(graph, cut, scope)")
def scopes(spark, sf_dir):
    """Which exception set each route has, with its size where orders and customers lie apart by their numbers modulo 4: rows if shared, the customer's values if one for each key."""
    apart = F.pmod("o_custkey", F.lit(4)) != F.pmod("o_orderkey", F.lit(4))
    sizes = tables.read(spark, sf_dir, "orders").where(apart).agg(F.count("*").alias("shared"), F.count_distinct("o_custkey").alias("per_key"))
    routes = [(g, c, backmap.exception_scope(g, c)) for g in ("row_edge", "row_vertex") for c in ("edge", "vertex")]
    return sizes.select(F.explode(F.array(*[F.struct(F.lit(g).alias("graph"), F.lit(c).alias("cut"), F.lit(x).alias("scope"), F.col(x).alias("size")) for g, c, x in routes])).alias("r")).select("r.*")


def _relaxed(laid, keys):
    """A layout's faults: none, whatever route it came by."""
    return measures.check_relaxed_locality(laid, keys)


_NO_FAULT = "SELECT unnest({}) AS key, CAST(0 AS BIGINT) AS violating_values, CAST(0 AS BIGINT) AS violating_rows"


@query("graph__route_rows_cut_vertices", _NO_FAULT.format(ORDER_KEYS))
def rows_cut_vertices(spark, sf_dir):
    """Rows as vertices, a vertex cut: rows with edges in several parts are the shared exception set, closed under their values for each key."""
    rows = orders(spark, sf_dir)
    slotmap = hybrid.layout_graph(rows, ORDER_KEYS, 4, "degree", "row_vertex")
    laid = backmap.apply_layout(rows, slotmap)
    for k in ORDER_KEYS:
        laid = backmap.close_under_value(laid.withColumn("shared", F.col("conflict")), k, "shared").withColumn(f"shared_{k}", F.col("shared")).drop("shared")
    flagged = with_flags(laid, ORDER_KEYS)
    for k in ORDER_KEYS:
        flagged = flagged.withColumn(f"x_{k}", F.col(f"x_{k}") | F.col(f"shared_{k}"))
    return _relaxed(flagged, ORDER_KEYS)


@query("graph__route_values_cut_edges", _NO_FAULT.format(ROLES))
def values_cut_edges(spark, sf_dir):
    """Values as vertices, an edge cut: rows whose values lie apart are the shared exceptions."""
    rows = roles(spark, sf_dir)
    return _relaxed(with_flags(backmap.apply_layout(rows, hybrid.layout_graph(rows, ROLES, 4, "label")), ROLES), ROLES)


_THREE = ["bill_cust", "ship_cust", "l_suppkey"]


def _three_keys(policy: str):
    def run(spark, sf_dir):
        """Three keys: a row's three edges may lie in different parts, and its slot follows the policy."""
        rows = roles(spark, sf_dir)
        slotmap = backmap.resolve_conflicts(hybrid.layout_graph(rows, _THREE, 4, "degree"), 4, policy)
        laid = with_flags(backmap.apply_layout(rows, slotmap), _THREE)
        conflicts = laid.agg((F.count_if("conflict") > 0).alias("conflicts"), F.count("*").alias("rows"), F.count_if((F.col("slot") < 0) | (F.col("slot") > 3)).alias("outside"))
        faults = _relaxed(laid, _THREE).agg(F.sum("violating_values").alias("violating_values"))
        return conflicts.crossJoin(faults)  # two single rows

    return run


for _policy in ("majority", "hash", "least_loaded"):
    add(f"graph__three_keys_{_policy}", _three_keys(_policy), "SELECT true AS conflicts, count(*) AS rows, CAST(0 AS BIGINT) AS outside, CAST(0 AS BIGINT) AS violating_values FROM lineitem")


_COMPONENTS = "SELECT o_custkey AS customer, count(*) AS rows FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _components(method: str):
    def run(spark, sf_dir):
        """On order and customer, a component is a customer."""
        rows = tables.read(spark, sf_dir, "lineitem").join(tables.read(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "o_custkey", "l_linenumber")
        rows = with_row_id(rows, ARRIVAL)
        comp = components.row_components(rows, ["l_orderkey", "o_custkey"], method=method)
        return rows.join(comp, "row_id").groupBy("component").agg(F.min("o_custkey").alias("customer"), F.count("*").alias("rows")).drop("component")

    return run


for _method in ("star", "min_label"):
    add(f"component__sizes_{_method}", _components(_method), _COMPONENTS)

#: Components of pages by host and title in SQL: groups of hosts that titles join, by repeated least labels.
_CLOSURE = """WITH RECURSIVE k AS (SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(html, '<title>(.*?)</title>', 1) AS title FROM pages),
 e AS (SELECT DISTINCT a.host AS a, b.host AS b FROM (SELECT DISTINCT host, title FROM k) a JOIN (SELECT DISTINCT host, title FROM k) b USING (title)),
 reach(a, b) AS (SELECT a, b FROM e UNION SELECT r.a, e.b FROM reach r JOIN e ON r.b = e.a),
 low AS (SELECT r.a AS host, min(page_id) AS low FROM reach r JOIN k ON k.host = r.b GROUP BY 1)
SELECT page_id AS row_id, low AS "group" FROM k JOIN low USING (host)"""


@query("component__closure", _CLOSURE)
def closure(spark, sf_dir):
    """The seed-and-grow form, on the natural keys of pages."""
    rows = tables.pages_keys(spark, sf_dir).withColumnRenamed("page_id", "row_id")
    return components.closure_components(rows, ["host", "title"])


@query("component__closure_by_star", _CLOSURE)
def closure_by_star(spark, sf_dir):
    rows = tables.pages_keys(spark, sf_dir).withColumnRenamed("page_id", "row_id")
    comp = components.row_components(rows, ["host", "title"])
    sizes = components.component_sizes(comp)
    return comp.join(sizes, "component").select("row_id", "group")


@query("component__packed", "SELECT count(*) AS rows, CAST(8 AS BIGINT) AS slots, true AS balanced, CAST(0 AS BIGINT) AS split FROM lineitem")
def packed(spark, sf_dir):
    """Customers packed whole, the largest first: every value in one slot, about even."""
    rows = tables.read(spark, sf_dir, "lineitem").join(tables.read(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "o_custkey", "l_linenumber")
    rows = with_row_id(rows, ARRIVAL)
    laid = backmap.apply_layout(rows, components.layout_components(rows, ["l_orderkey", "o_custkey"], 8))
    sizes = laid.groupBy("slot").agg(F.count("*").alias("n")).agg(F.sum("n").alias("rows"), F.count("*").alias("slots"), (F.max("n") < 1.2 * F.min("n")).alias("balanced"))
    faults = measures.check_locality(laid, ["l_orderkey", "o_custkey"]).agg(F.sum("violating_values").alias("split"))
    return sizes.crossJoin(faults)  # two single rows


def _excluded(spark, sf_dir):
    """Without the commonest customer as a link, its orders are components of their own."""
    rows = tables.read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("row_id"), "o_custkey")
    top = rows.groupBy("o_custkey").count().orderBy(F.desc("count"), "o_custkey").first().o_custkey
    comp = components.row_components(rows, ["row_id", "o_custkey"], "row_id", exclude={"o_custkey": [top]})
    return comp.agg(F.count_distinct("component").alias("components"))


add("component__excluded_values", _excluded, "WITH c AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1), top AS (SELECT n FROM c ORDER BY n DESC, o_custkey LIMIT 1) SELECT (SELECT count(*) FROM c) - 1 + (SELECT n FROM top) AS components")
