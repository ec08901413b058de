import numpy as np
import pytest
from pyspark.sql import functions as F

from mklayout.functions.measures import check_relaxed_locality, graph_bounds, plan_exchanges
from mklayout.operators import components as C
from mklayout.operators import cuts, graphs
from mklayout.operators.backmap import aligned_slot_ids, apply_layout, resolve_conflicts
from mklayout.operators.exceptions import with_flags
from mklayout.operators.hybrid import assign_hybrid, assign_with_key_dropping, layout_graph, trivial_layout
from mklayout.plans.rewrite import LayoutFrame, agg_split, derive_dimension_layout, join_split, window_split, write_layout
from mklayout.session import configure, with_row_id


def union_find(rows):
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for i, r in rows:
        for k, v in enumerate(r):
            a, b = find(("row", i)), find((k, v))
            root[b] = a
    groups = {}
    for i, _ in rows:
        groups.setdefault(find(("row", i)), set()).add(i)
    return sorted(map(sorted, groups.values()))


def grouped(df, name):
    out = {}
    for r in df.collect():
        out.setdefault(r[name], []).append(r.row_id)
    return sorted(map(sorted, out.values()))


def test_closure_equals_components(spark):
    seeds = [(1, 1), (1, 2), (2, 3), (3, 3), (2, 4)]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(seeds)], "row_id long, a int, b int")
    assert grouped(C.closure_components(df, ["a", "b"]), "group") == [[0, 1], [2, 3, 4]]
    assert grouped(C.closure_components(df, ["a", "b"], exclude={"a": [2]}), "group") == [[0, 1], [2, 3], [4]]
    assert grouped(C.row_components(df, ["a", "b"], exclude={"a": [2]}), "component") == [[0, 1], [2, 3], [4]]
    r = np.random.default_rng(0)
    rows = [(i, (int(a), int(b), int(c))) for i, (a, b, c) in enumerate(r.integers(0, 40, (45, 3)))]
    df = spark.createDataFrame([(i, *x) for i, x in rows], "row_id long, a int, b int, c int")
    for method in ("star", "min_label"):
        assert grouped(C.row_components(df, ["a", "b", "c"], method=method), "component") == union_find(rows)


def test_graph_sizes(spark):
    r = np.random.default_rng(1)
    df = spark.createDataFrame([(i, int(a), int(b), int(c)) for i, (a, b, c) in enumerate(r.integers(0, 8, (60, 3)))], "row_id long, a int, b int, c int")
    keys = ["a", "b", "c"]
    bound = graph_bounds(60, [8, 8, 8])
    assert graphs.row_edge_graph(df, keys).count() == bound["row_edge_e"] == 180
    multi = graphs.row_vertex_graph(df, keys)
    assert multi.count() == graphs.row_vertex_bound(df, keys) <= bound["row_vertex_e_max"]
    assert graphs.row_vertex_graph(df, keys, form="weighted").agg(F.sum("weight")).first()[0] == multi.count()
    assert graphs.row_vertex_graph(df, keys, form="path").count() == sum(60 - df.select(k).distinct().count() for k in keys)
    with pytest.raises(MemoryError):
        graphs.row_vertex_graph(df, keys, limit=10)


def test_row_graphs_are_not_refused_for_their_size(spark):
    """One value of 10,200 rows: 52 million edges, which a bound of 50 million used to refuse, as pairs and as cliques."""
    df = spark.range(10_200).select(F.col("id").alias("row_id"), F.lit(1).alias("a"), F.col("id").alias("b"), F.expr("nullif(id % 5100, 0)").alias("c"))
    n = 10_200 * 10_199 // 2
    for form in ("multi", "weighted"):
        assert graphs.row_vertex_graph(df, ["a", "b"], form=form).count() == n
    assert graphs.edge_count(graphs.row_vertex_cliques(df, ["a", "b"], form="distinct")).first().edges == n
    weights = graphs.row_vertex_graph(df, ["c", "a"], form="weighted").groupBy("weight").count().collect()
    assert {r.weight: r["count"] for r in weights} == {1: n - 5099, 2: 5099}


def test_row_graph_weights_match_pairs(spark):
    """Weights, multigraph and cliques against all pairs, with NULL keys, which agree with nothing."""
    r = np.random.default_rng(6)
    rows = [(i, *[None if x == 0 else int(x) for x in r.integers(0, 5, 3)]) for i in range(70)]
    df, keys = spark.createDataFrame(rows, "row_id long, a int, b int, c int"), ["a", "b", "c"]
    want = {(x[0], y[0]): sum(p is not None and p == q for p, q in zip(x[1:], y[1:])) for x in rows for y in rows if x[0] < y[0]}
    want = {k: w for k, w in want.items() if w}
    assert sorted(map(tuple, graphs.row_vertex_graph(df, keys, form="weighted").collect())) == sorted((*k, w) for k, w in want.items())
    for form in ("multi", "distinct"):
        assert graphs.edge_count(graphs.row_vertex_cliques(df, keys, form=form)).first().edges == graphs.row_vertex_graph(df, keys, form=form).count()


@pytest.fixture(scope="module")
def frame(spark):
    data = [(i, i % 50, (i % 50 if i % 9 else (i * 7) % 50), float(i % 5)) for i in range(2000)]
    df = spark.createDataFrame(data, "row_id long, a long, b long, q double")
    return LayoutFrame(with_flags(apply_layout(df, assign_hybrid(df, ["a", "b"], 4)), ["a", "b"]), ["a", "b"], 4)


@pytest.mark.parametrize("cut", ["expansion", "random", "degree", "label"])
def test_cuts_give_relaxed_layouts(spark, frame, cut):
    df = frame.df.select("row_id", "a", "b")
    got = layout_graph(df, ["a", "b"], 4, cut)
    laid = with_flags(apply_layout(df, got), ["a", "b"])
    assert laid.count() == 2000 and all(r.violating_values == 0 for r in check_relaxed_locality(laid, ["a", "b"]).collect())
    assert resolve_conflicts(got, 4).where("slot < 0 or slot > 3").count() == 0


def test_expansion_takes_every_edge_within_room(spark, frame):
    edges = graphs.row_edge_graph(frame.df, ["a", "b"], form="weighted").select("src", "dst", "weight")
    parts = cuts.neighbour_expansion(edges, 4, seed=3)
    assert parts.count() == edges.count()
    loads = [r[1] for r in parts.groupBy("part").agg(F.sum("weight")).collect()]
    assert max(loads) <= 1.5 * 2000 / 4


def test_plan_shapes(spark, frame):
    before = spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition")
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    stored = write_layout(frame)
    try:
        clean = stored.df.where("not x_a").groupBy("slot", "a").agg(F.sum("q"))
        assert plan_exchanges(clean) == 0
        assert plan_exchanges(agg_split(stored, ["a"], [F.sum("q").alias("s")])) == 1
        assert sorted(map(tuple, agg_split(stored, ["b"], [F.sum("q").alias("s")]).collect())) == sorted(map(tuple, frame.df.groupBy("b").agg(F.sum("q")).collect()))
        assert plan_exchanges(window_split(stored, "a", ["row_id"], {"n": lambda w: F.row_number().over(w)})) == 1
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        configure(spark)
        dim = spark.range(60).select(F.col("id").alias("k"), (F.col("id") * 2).alias("twice"))
        dims = write_layout(derive_dimension_layout(dim, "k", frame, "a"))
        joined = stored.df.where("not x_a").join(dims.df.where("not x_k").withColumnRenamed("slot", "s2"), (F.col("slot") == F.col("s2")) & (F.col("a") == F.col("k")))
        assert plan_exchanges(joined) == 0
        for how in ("inner", "left", "right", "full", "left_semi", "left_anti"):
            got = join_split(stored, dims, "a", "k", how).count()
            assert got == frame.df.join(dim, F.col("a") == F.col("k"), how).count()
    finally:
        spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", before)
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    ids = aligned_slot_ids(spark, 8)
    assert len(set(ids)) == 8


def test_key_dropping_and_trivial(spark):
    df = spark.createDataFrame([(i, i % 40, i % 40, (i * 37 + i // 7) % 11) for i in range(800)], "row_id long, a long, b long, c long")
    slots, dropped = assign_with_key_dropping(df, ["a", "b", "c"], 4)
    assert dropped == ["c"] and slots.count() == 800
    assert trivial_layout(df, ["a"], 4).where("x_a").count() == 800


def test_row_ids_are_dense(spark):
    df = spark.createDataFrame([(3,), (1,), (1,), (2,)], "v int").repartition(4)
    assert [(r.v, r.row_id) for r in with_row_id(df).orderBy("row_id").collect()] == [(1, 0), (1, 1), (2, 2), (3, 3)]


def test_least_loaded_reads_its_map_once(spark):
    """The slot map, a whole graph layout, is made once: later steps read it from where it was staged."""
    from mklayout.operators.backmap import resolve_conflicts

    made = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            made.add(len(b))
            yield b

    rows = spark.createDataFrame([(i, 0 if i < 60 else i % 2, i >= 80, 0) for i in range(100)], "row_id long, slot int, conflict boolean, raw_part int")
    got = resolve_conflicts(rows.mapInPandas(count, rows.schema), 4).collect()
    assert len(got) == 100 and made.value == 100
    assert {r.slot for r in got if not r.conflict} == {0, 1} and {r.slot for r in got if r.conflict} <= {1, 2, 3}
