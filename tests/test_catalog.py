"""The registry's own promises: every query has a name once, plans have the shapes that the engine is for, workloads show the findings."""

import pytest
from pyspark.sql import functions as F

from mklayout import catalog
from mklayout.catalog import workloads
from mklayout.functions import measures
from mklayout.operators.maintain import insert_rows, state_of
from mklayout.operators.onepass import MARK
from mklayout.plans import rewrite

SMALL = "/root/testdata/sf0.01"
#: Queries that once gave constants, or counted rows without reading a column.
ON_TABLES = ["check__derived", "graph__scopes", "measure__responsibility_moves", "measure__subslots", "ops__key_pairs", "search__acceptance", "search__all_sets", "search__pairs", "update__rebuild_rule", "workload__replication_cost"]


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_oracles_belong_to_queries():
    assert set(catalog.oracle_sql()) <= set(catalog.queries()) and len(catalog.queries()) > 200


@pytest.mark.parametrize("name", ["plan__exchanges", "workload__exp2_order", "workload__matching_key", "measure__shuffled_rows", "workload__order_sensitivity", "workload__exp1_shapes", "agg_split__choice", *ON_TABLES])
def test_findings(spark, name):
    import duckdb

    got = catalog.queries()[name](spark, SMALL)
    columns = sorted(got.columns)
    tables = duckdb.connect()
    for table in ("customer", "orders", "lineitem", "region", "nation"):
        tables.execute(f"CREATE VIEW {table} AS FROM '{SMALL}/{table}.parquet'")
    want = tables.sql(catalog.oracle_sql()[name])
    assert rows(got.select(*columns)) == sorted((tuple(r[want.columns.index(c)] for c in columns) for r in want.fetchall()), key=str)


def test_steps_outside_the_rule_are_refused(spark):
    from mklayout.catalog.inputs import onepass_layout, quantity

    frame = onepass_layout(spark, SMALL)
    with pytest.raises(rewrite.UnsupportedShape):
        frame.through(lambda d: d.groupBy("slot", "bill_cust", "ship_cust", "x_bill_cust", "x_ship_cust").count())
    with pytest.raises(rewrite.UnsupportedShape):
        frame.through(lambda d: d.drop("ship_cust"))
    narrow = rewrite.agg_any(frame, lambda d: d.where("l_linenumber = 1"), ["ship_cust"], quantity())
    wide = rewrite.agg_any(frame, lambda d: d.dropDuplicates(["row_id"]).where("l_linenumber = 1"), ["ship_cust"], quantity())
    assert rows(narrow) == rows(wide)


def test_a_small_side_is_not_split(spark):
    from mklayout.catalog.join_queries import customers, fact

    whole = rewrite.join_any(fact(spark, SMALL), customers(spark, SMALL), "ship_cust", "c_custkey", "left", 1 << 40)
    split = rewrite.join_any(fact(spark, SMALL), customers(spark, SMALL), "ship_cust", "c_custkey", "left", 0)
    assert "BroadcastHashJoin" in whole._jdf.queryExecution().executedPlan().toString()
    assert "Union" in split._jdf.queryExecution().executedPlan().toString()
    assert whole.count() == split.count()


def test_inserts_touch_few_slots(spark):
    df = spark.createDataFrame([(i, i % 50, i % 50) for i in range(1000)], "row_id long, a long, b long")
    from mklayout.catalog.inputs import placed
    from mklayout.operators.hybrid import assign_hybrid

    frame = placed(df, assign_hybrid(df, ["a", "b"], 4), ["a", "b"], 4)
    clean = {r.token: r.slot for r in state_of(frame).latest().collect()}
    assert len(clean) == 100 and MARK not in clean.values()
    new = spark.createDataFrame([(2000, 3, 3), (2001, 77, None), (2002, 3, 4), (2003, None, None)], "row_id long, a long, b long")
    after = insert_rows(frame, new)
    assert after.df.count() == 1004 and sum(after.state.sizes) == 1004
    assert all(r.violating_values == 0 for r in measures.check_relaxed_locality(after.df, ["a", "b"]).collect())
    again = insert_rows(after, spark.createDataFrame([(2004, 77, 5)], "row_id long, a long, b long"), after.state)
    assert all(r.violating_values == 0 for r in measures.check_relaxed_locality(again.df, ["a", "b"]).collect())
    if clean["0:=3"] != clean["1:=4"]:
        assert after.df.where("a = 3 or b = 4").where("not (x_a or x_b)").count() == 0 or after.df.where(F.col("x_a") | F.col("x_b")).count() > 0


def test_layouts_of_the_experiment_answer_alike(spark):
    found = workloads.layouts(spark, SMALL)
    for name in ("many_ship", "few_nation"):
        answers = {layout: rows(workloads.answer(copies, workloads.GROUPS[name])) for layout, copies in found.items()}
        first = answers["hash bill_cust"]
        assert all(a == first for a in answers.values())


def test_shuffled_counts_rows(spark):
    df = spark.range(1000).repartition(4, "id").groupBy((F.col("id") % 7).alias("k")).agg(F.count("*").alias("n"))
    got = measures.shuffled(df)
    assert got["exchanges"] == 2 and got["rows"] >= 1000


def test_key_pairs_read_their_columns(spark):
    """The table function sees the rows' values: the scan is not of a row count alone."""
    plan = catalog.queries()["ops__key_pairs"](spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert all(c in plan.split("ReadSchema: ")[1].split("\n")[0] for c in ("c_custkey", "c_nationkey", "c_mktsegment"))
