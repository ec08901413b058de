"""The experiments on the given tables: quality of layouts, queries over many layouts, search for key sets, and their costs.

The fact has two roles of a customer, which agree but for a twentieth of the orders (many values), and the billing
customer's nation, region and segment (few values). Group `many` aggregates on the roles, group `few` on the others.
"""

from __future__ import annotations

import random
from functools import partial, reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import measures
from ..operators import baselines, graphs, hybrid, onepass
from ..operators.backmap import apply_layout
from ..operators.exceptions import with_flags
from ..plans import candidates, rewrite
from ..plans.rewrite import LayoutFrame, write_layout
from ..session import staged, with_row_id, work_dir
from ..sources import tables
from .inputs import ARRIVAL, BILL_SHIP, ROLES, once, quantity, roles
from .registry import add, query

FEW = ["c_nationkey", "n_regionkey", "c_mktsegment"]
#: Six aggregates: three on columns of many values, three on columns of few.
GROUPS = {"many_bill": ["bill_cust"], "many_ship": ["ship_cust"], "many_both": ROLES, "few_nation": ["c_nationkey"], "few_region": ["n_regionkey"], "few_segment": ["c_mktsegment"]}
PARTS = 32


def wide(spark, sf_dir) -> DataFrame:
    """The two-role lines with the billing customer's nation, region and segment."""
    def make():
        c = tables.read(spark, sf_dir, "customer").join(tables.read(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        c = c.select(F.col("c_custkey").alias("bill_cust"), *FEW)
        return staged(roles(spark, sf_dir).join(c, "bill_cust"), "wide")

    return once(spark, sf_dir, "wide", make)


def _local_on(rows: DataFrame, key: str, parts: int) -> LayoutFrame:
    """A layout by one column's hash: local on it without an exception."""
    return LayoutFrame(baselines.layout_hash(rows, key, parts).withColumn(f"x_{key}", F.lit(False)), [key], parts)


def _many_keys(rows: DataFrame, keys: list[str], parts: int) -> LayoutFrame:
    slotmap = onepass.assign_sequential(rows, keys, parts, ARRIVAL, unit="combination")
    return LayoutFrame(with_flags(apply_layout(rows, slotmap), keys), keys, parts)


def layouts(spark, sf_dir, parts: int = PARTS) -> dict[str, dict[str, LayoutFrame]]:
    """Stored layouts by name; each has copies by the column they are local on, or one under an empty name."""
    def make():
        rows = wide(spark, sf_dir)
        by_hash = {k: write_layout(_local_on(rows, k, parts)) for k in [*ROLES, *FEW]}
        levels = baselines.layout_hierarchical(rows, ROLES, [4, parts // 4])
        out = {f"hash {k}": {"": frame} for k, frame in by_hash.items()}
        out["hierarchical"] = {"": LayoutFrame(staged(levels, "levels"), [], parts)}
        out["replicated"] = by_hash
        out["multi many"] = {"": write_layout(_many_keys(rows, ROLES, parts))}
        out["multi few"] = {"": write_layout(_many_keys(rows, FEW, parts))}
        return out

    return once(spark, sf_dir, f"experiment layouts {parts}", make)


def answer(copies: dict[str, LayoutFrame], group: list[str]) -> DataFrame:
    """The aggregate over a layout: on the copy that fits, split where it is local on one of the columns."""
    frame = copies[baselines.pick_replica(copies, group)] if len(copies) > 1 else copies[""]
    if "s1" in frame.df.columns and group == [ROLES[0]]:
        return baselines.hierarchical_view(frame.df, 1, group[0], quantity())
    if "s2" in frame.df.columns and group == [ROLES[1]]:
        return baselines.hierarchical_view(frame.df, 2, group[0], quantity())
    return rewrite.agg_split(frame, group, quantity())


LAYOUTS = [*(f"hash {k}" for k in [*ROLES, *FEW]), "hierarchical", "replicated", "multi many", "multi few"]
_WIDE = BILL_SHIP + ", w AS (SELECT bs.*, c_nationkey, n_regionkey, c_mktsegment FROM bs JOIN customer ON bill_cust = c_custkey JOIN nation ON c_nationkey = n_nationkey)"


def _answer(layout: str, name: str):
    def run(spark, sf_dir):
        return answer(layouts(spark, sf_dir)[layout], GROUPS[name])

    return run


for _layout in LAYOUTS:
    for _name, _group in GROUPS.items():
        add(f"workload__answer_{_layout.replace(' ', '_')}_{_name}", _answer(_layout, _name), f"{_WIDE} SELECT {', '.join(_group)}, sum(l_quantity) AS qty, count(*) AS n FROM w GROUP BY {', '.join(_group)}")


def costs(spark, sf_dir, parts: int = PARTS) -> DataFrame:
    """(layout, query, exchanges, rows and bytes shuffled, seconds: the median of three runs) of every layout and aggregate."""
    rows = []
    for layout, copies in layouts(spark, sf_dir, parts).items():
        for name, group in GROUPS.items():
            moved = measures.shuffled(answer(copies, group))
            seconds = measures.median_runs(lambda copies=copies, group=group: measures.query_seconds(answer(copies, group)))
            rows.append((layout, name, moved["exchanges"], moved["rows"], moved["bytes"], seconds))
    return spark.createDataFrame(rows, "layout string, query string, exchanges long, shuffled_rows long, shuffled_bytes long, seconds double")


@query("workload__exp2_costs")
def exp2_costs(spark, sf_dir):
    return costs(spark, sf_dir)


@query("workload__exp2_robustness")
def exp2_robustness(spark, sf_dir):
    """(layout, queries, max and mean slowdown against each query's best layout), for both groups of queries."""
    times: dict[str, dict[str, float]] = {}
    for r in costs(spark, sf_dir).collect():  # a row for each layout and aggregate
        times.setdefault(r.layout, {})[r.query] = r.seconds
    out = []
    for kind in ("many", "few"):
        part = {layout: {q: t for q, t in of.items() if q.startswith(kind)} for layout, of in times.items()}
        out += [(layout, kind, x["max"], x["mean"]) for layout, x in measures.robustness(part).items()]
    return spark.createDataFrame(out, "layout string, queries string, max double, mean double")


@query("workload__exp2_order", "SELECT * FROM (VALUES ('bill_cust', true, true), ('ship_cust', true, true)) t(grouped, fewer_than_other, more_than_own)")
def exp2_order(spark, sf_dir):
    """On either role, the layout on both shuffles fewer rows than the other role's hash layout, and more than its own."""
    found, many = layouts(spark, sf_dir), []
    for key, other in (ROLES, ROLES[::-1]):
        rows = {name: measures.shuffled(rewrite.agg_split(found[name][""], [key], quantity(), 1) if key in found[name][""].keys else baselines.plain_one_phase(found[name][""].df, [key], quantity(), PARTS))["rows"] for name in (f"hash {key}", f"hash {other}", "multi many")}
        many.append((key, rows["multi many"] < rows[f"hash {other}"], rows["multi many"] >= rows[f"hash {key}"]))
    return spark.createDataFrame(many, "grouped string, fewer_than_other boolean, more_than_own boolean")


@query("workload__matching_key", "SELECT * FROM (VALUES ('c_mktsegment', 1), ('bill_cust', 0), ('ship_cust', 1)) t(grouped, exchanges)")
def matching_key(spark, sf_dir):
    """A hash layout on one column: no shuffle for groups of that column, one for any other."""
    frame = layouts(spark, sf_dir)["hash bill_cust"][""]
    plans = {k: frame.df.groupBy("slot", k).agg(*quantity()) if k in frame.keys else frame.df.groupBy(k).agg(*quantity()) for k in ("bill_cust", "ship_cust", "c_mktsegment")}
    return spark.createDataFrame([(k, measures.plan_exchanges(p)) for k, p in plans.items()], "grouped string, exchanges int")


# experiment 1: quality of layouts by key set, number of slots and method

def key_sets(spark, sf_dir) -> dict[str, tuple[DataFrame, list[str], list[str]]]:
    """Named key sets: rows with row_id, keys, order of arrival."""
    w = wide(spark, sf_dir)
    nation = tables.read(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    named = w.join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    pages = tables.pages_keys(spark, sf_dir).withColumnRenamed("page_id", "row_id")
    return {
        "two roles": (w, ROLES, ARRIVAL),
        "order and customer": (w, ["l_orderkey", "bill_cust"], ARRIVAL),
        "host and title": (pages, ["host", "title"], ["row_id"]),
        "few values, correlated": (w, ["c_nationkey", "n_regionkey"], ARRIVAL),
        "few values, correlated, three": (named, ["c_nationkey", "n_regionkey", "n_name"], ARRIVAL),
        "few values, one uncorrelated": (w, ["c_nationkey", "n_regionkey", "c_mktsegment"], ARRIVAL),
        "three roles": (w, ["l_orderkey", *ROLES], ARRIVAL),
        "roles and supplier": (w, [*ROLES, "l_suppkey"], ARRIVAL),
    }


def quality_row(rows: DataFrame, keys: list[str], parts: int, slotmap: DataFrame) -> tuple[float | None, float, int, list[float]]:
    laid = staged(with_flags(apply_layout(rows.select("row_id", *keys), slotmap), keys), "laid")
    a = measures.imbalance(laid, parts).first()
    rates = {r.key: r.percent for r in measures.exception_rates(laid, keys).collect()}  # a row for each key
    return a.alpha, a.alpha_nonempty, a.empty_slots, [round(rates[k], 3) for k in keys]


def _exp1(method, parts: list[int], names: list[str] | None = None):
    def run(spark, sf_dir):
        out, sets = [], key_sets(spark, sf_dir)
        for name, (rows, keys, order) in ((n, sets[n]) for n in names or sets):
            for n in parts:
                got = quality_row(rows, keys, n, method(rows, keys, n, order))
                out.append((name, ",".join(keys), n, *got))
        return spark.createDataFrame(out, "name string, keys string, slots int, alpha double, alpha_nonempty double, empty_slots long, exceptions array<double>")

    return run




@query("workload__exp1_onepass")
def exp1_onepass(spark, sf_dir):
    """Each key set's combinations are made once; the one-task assignments to 4, 32 and 96 slots run side by side and are measured by combination."""
    def measured(name, keys, units, n):
        q = measures.assigned_quality(onepass.assign_combinations(units, len(keys), n), len(keys), n)
        return name, ",".join(keys), n, q["alpha"], q["alpha_nonempty"], q["empty"], [round(x, 3) for x in q["exc"]]

    units = {name: (keys, onepass.combinations(rows, keys, order)) for name, (rows, keys, order) in key_sets(spark, sf_dir).items()}
    out = measures.at_once([partial(measured, name, keys, u, n) for name, (keys, u) in units.items() for n in (4, 32, 96)])
    return spark.createDataFrame(out, "name string, keys string, slots int, alpha double, alpha_nonempty double, empty_slots long, exceptions array<double>")


add("workload__exp1_graph", _exp1(lambda rows, keys, n, order: hybrid.layout_graph(rows, keys, n, "expansion"), [4], ["two roles", "host and title", "few values, correlated", "roles and supplier"]))


@query("workload__exp1_shapes", "SELECT * FROM (VALUES ('correlated beats uncorrelated', true), ('many values beat few at 96 slots', true), ('three keys need all pairs', true)) t(finding, holds)")
def exp1_shapes(spark, sf_dir):
    """What quality depends on: correlation, number of values, and good subsets."""
    sets = key_sets(spark, sf_dir)

    def worst(name: str, parts: int) -> tuple[float, float]:
        rows, keys, order = sets[name]
        alpha, nonempty, empty, rates = quality_row(rows, keys, parts, onepass.assign_sequential(rows, keys, parts, order, unit="combination"))
        return max(rates), (float("inf") if empty else nonempty)

    many4, few96, many96 = worst("two roles", 4), worst("few values, correlated", 96), worst("order and customer", 96)
    bad, spoilt = worst("few values, one uncorrelated", 4), worst("roles and supplier", 4)
    rows = [("correlated beats uncorrelated", many4[0] < bad[0]), ("many values beat few at 96 slots", many96[1] < few96[1]), ("three keys need all pairs", many4[0] < spoilt[0])]
    return spark.createDataFrame(rows, "finding string, holds boolean")


@query("workload__order_sensitivity", "SELECT * FROM (VALUES ('path', CAST(1 AS BIGINT), true), ('shuffled 1', CAST(4 AS BIGINT), false), ('shuffled 2', CAST(4 AS BIGINT), false), ('shuffled 3', CAST(4 AS BIGINT), false)) t(arrival, slots, no_exception)")
def order_sensitivity(spark, sf_dir):
    """Rows (0, 0), (1, 0), (1, 1), (2, 1), ..: along the path all go to one slot; shuffled, they fill all slots and leave exceptions."""
    chain, out = [((i + 1) // 2, i // 2) for i in range(2000)], []
    for name, seed in (("path", None), ("shuffled 1", 1), ("shuffled 2", 2), ("shuffled 3", 3)):
        rows = list(chain)
        if seed:
            random.Random(seed).shuffle(rows)
        df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "row_id long, a long, b long")
        laid = with_flags(apply_layout(df, onepass.assign_sequential(df, ["a", "b"], 4, ["row_id"])), ["a", "b"])
        r = laid.agg(F.count_distinct("slot").alias("slots"), (F.count_if(F.col("x_a") | F.col("x_b")) == 0).alias("clean")).first()
        out.append((name, r.slots, r.clean))
    return spark.createDataFrame(out, "arrival string, slots long, no_exception boolean")


@query("workload__shuffled_arrivals")
def shuffled_arrivals(spark, sf_dir):
    """The two roles in three random orders of arrival: exceptions and balance of each."""
    rows = roles(spark, sf_dir)

    def measured(seed):
        mixed = rows.withColumn("turn", F.xxhash64("row_id", F.lit(seed)))
        q = measures.assigned_quality(onepass.assigned_rows(mixed, ROLES, 4, ["turn"]), 2, 4)
        return seed, q["alpha"], q["alpha_nonempty"], q["empty"], [round(x, 3) for x in q["exc"]]

    out = measures.at_once([partial(measured, seed) for seed in (1, 2, 3)])
    return spark.createDataFrame(out, "seed int, alpha double, alpha_nonempty double, empty_slots long, exceptions array<double>")


# experiment 3: search over every given table

def searched(spark, sf_dir) -> dict[str, tuple[DataFrame, list[str]]]:
    """Tables with row_id, and the columns among which key sets are searched."""
    docs = tables.documents_keys(spark, sf_dir).withColumnRenamed("doc_id", "row_id")
    part = tables.read(spark, sf_dir, "part").select(F.col("p_partkey").alias("row_id"), "p_partkey", "p_name", "p_brand", "p_retailprice")
    talks = tables.read(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.md5("text").alias("said"))
    orders = tables.read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("row_id"), "o_orderkey", "o_custkey", F.to_date("o_orderdate").alias("day"))
    return {
        "lines": (roles(spark, sf_dir), ["l_orderkey", *ROLES, "bill_demo"]),
        "documents": (docs, ["whole", "start", "source", "lang"]),
        "parts": (part, ["p_partkey", "p_name", "p_brand", "p_retailprice"]),
        "pages": (tables.pages_keys(spark, sf_dir).withColumnRenamed("page_id", "row_id"), ["host", "title"]),
        "conversations": (with_row_id(talks, ["conv_id", "turn"]), ["conv_id", "said", "role"]),
        "events": (tables.events_keys(spark, sf_dir).withColumnRenamed("event_id", "row_id"), ["user_id", "event_type", "k"]),
        "orders": (orders, ["o_orderkey", "o_custkey", "day"]),
    }


@query("workload__exp3_search")
def exp3_search(spark, sf_dir):
    """(table, keys, alpha, exceptions) of every good key set: pairs correlated above 0.9, then sets all of whose subsets are good."""
    out = []
    for name, (rows, columns) in searched(spark, sf_dir).items():
        for keys, q in candidates.search_keys(rows.select("row_id", *columns), columns, 4, max_alpha=1.3).items():
            out.append((name, ",".join(keys), q["alpha"], [round(q["exc"][k], 3) for k in keys]))
    return spark.createDataFrame(out, "table string, keys string, alpha double, exceptions array<double>")


@query("workload__exp3_roles", BILL_SHIP + "SELECT 'l_orderkey,bill_cust,ship_cust,bill_demo' AS keys, count(*) AS rows, true AS order_has_none, true AS roles_have_few FROM bs")
def exp3_roles(spark, sf_dir):
    """Order, both roles and a group of customers together: none for the order, under a quarter of the rows for either role.

    The group of five customers has about half of the rows: one exception marks all five.
    """
    keys = ["l_orderkey", *ROLES, "bill_demo"]
    rows = roles(spark, sf_dir)
    slotmap = onepass.assign_sequential(rows, keys, 4, ARRIVAL, unit="combination")
    *_, rates = quality_row(rows, keys, 4, slotmap)
    return slotmap.agg(F.lit(",".join(keys)).alias("keys"), F.count("*").alias("rows")).withColumns({"order_has_none": F.lit(rates[0] == 0), "roles_have_few": F.lit(max(rates[1:3]) < 25)})


# what layouts cost

@query("workload__runtime_breakdown")
def runtime_breakdown(spark, sf_dir):
    """(method, step, seconds) of a graph layout and a one-pass layout of the two roles."""
    rows, out = roles(spark, sf_dir), []
    seconds, step = measures.stage_timer()
    edges = step("table to graph", lambda: staged(graphs.row_edge_graph(rows, ROLES, form="weighted").groupBy("src", "dst").agg(F.sum("weight").alias("weight")), "edges"))
    parts = step("partition", lambda: staged(hybrid.PARTITIONERS["expansion"](edges, 4, 0), "parts"))
    slotmap = step("graph to table", lambda: staged(hybrid.backmap_row_edge(parts, rows, ROLES, 4), "slotmap"))
    step("repartition", lambda: write_layout(LayoutFrame(with_flags(apply_layout(rows, slotmap), ROLES), ROLES, 4)))
    out += [("graph", k, v) for k, v in seconds.items()]
    seconds, step = measures.stage_timer()
    slotmap = step("assign", lambda: onepass.assign_sequential(rows, ROLES, 4, ARRIVAL))
    step("load", lambda: write_layout(LayoutFrame(with_flags(apply_layout(rows, slotmap), ROLES), ROLES, 4)))
    out += [("one pass", k, v) for k, v in seconds.items()]
    return spark.createDataFrame(out, "method string, step string, seconds double")


def stored_bytes(spark, path: str) -> int:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


@query("workload__replication_cost", "SELECT CAST(5 AS BIGINT) AS copies, true AS about_as_many_times")
def replication_cost(spark, sf_dir):
    """A copy for each of five columns, each with all lines: about five times the bytes of one."""
    copies = layouts(spark, sf_dir)["replicated"]
    sizes = {k: stored_bytes(spark, f"{work_dir(spark)}/{f.table}") for k, f in copies.items()}
    ratio = measures.storage_ratio(sizes, ROLES[0])
    digest = lambda df: tuple(df.agg(F.count("*"), F.sum("l_orderkey"), F.sum("l_partkey")).first())
    lines = digest(tables.read(spark, sf_dir, "lineitem"))
    whole = sum(digest(f.df) == lines for f in copies.values())
    return spark.createDataFrame([(whole, 3.5 < ratio < 6.5)], "copies long, about_as_many_times boolean")


@query("workload__hierarchical_skew", BILL_SHIP + """, w AS (SELECT bill_cust % 4 AS a, ship_cust % 4 AS b, l_partkey % 4 AS c, l_suppkey % 4 AS d FROM bs)
SELECT keys, round(max(n) / min(n), 6) AS skew FROM (SELECT 'bill_cust,ship_cust' AS keys, count(*) AS n FROM w GROUP BY a, b UNION ALL SELECT 'l_partkey,l_suppkey', count(*) FROM w GROUP BY c, d) GROUP BY keys""")
def hierarchical_skew(spark, sf_dir):
    """Sub-slots of correlated keys differ in size many times more than those of independent ones."""
    from .inputs import modulo

    def skew(keys):
        laid = baselines.layout_hierarchical(roles(spark, sf_dir), keys, [4, 4], modulo)
        return laid.groupBy("slot").agg(F.count("*").alias("n")).agg(F.lit(",".join(keys)).alias("keys"), F.round(F.max("n") / F.min("n"), 6).alias("skew"))

    return reduce(DataFrame.union, [skew(k) for k in (ROLES, ["l_partkey", "l_suppkey"])])
