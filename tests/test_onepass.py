import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from mklayout.functions.measures import check_locality, check_relaxed_locality, check_value_closed, imbalance, plan_exchanges
from mklayout.operators.backmap import apply_layout
from mklayout.operators.exceptions import with_flags
from mklayout.operators.onepass import MARK, Assigner, assign_file, assign_locked, assign_optimistic, assign_sequential, case_counts


def spans(rows, slots, k):
    out = []
    for i in range(k):
        seen = {}
        for r, s in zip(rows, slots):
            if r[i] is not None:
                seen.setdefault(r[i], set()).add(s)
        out.append({v for v, x in seen.items() if len(x) > 1})
    return out


@settings(max_examples=300, deadline=None)
@given(st.integers(1, 5), st.integers(1, 8), st.data(), st.sampled_from(["least_filled", "hash", "round_robin", "random"]), st.sampled_from(["rotate", "first", "rarest", "largest"]))
def test_marks_are_values_that_span_slots(k, slots, data, choose, decide):
    rows = data.draw(st.lists(st.tuples(*[st.one_of(st.none(), st.integers(0, 4))] * k), max_size=40))
    a = Assigner(k, slots, choose, decide)
    got = [a.assign(r)[0] for r in rows]
    assert sum(a.sizes) == len(rows) == sum(a.cases)
    for i, odd in enumerate(spans(rows, got, k)):
        assert {v for v, s in a.maps[i].items() if s == MARK} == odd
        assert all(r[i] is None or a.maps[i][r[i]] in (MARK, s) for r, s in zip(rows, got))
    if slots == 1 or k == 1:
        assert not any(spans(rows, got, k))


def brute(rows, slots):
    """An independent statement of the rotating, least-filled method."""
    k = len(rows[0]) if rows else 0
    maps, load, turn, out = [{} for _ in range(k)], [0] * slots, 0, []
    for r in rows:
        usable = {i: maps[i][r[i]] for i in range(k) if r[i] is not None and maps[i].get(r[i], "x") not in ("x", "marked")}
        if not usable:
            s = load.index(min(load))
        elif len(set(usable.values())) == 1:
            s = next(iter(usable.values()))
        else:
            key = next(i for i in itertools.islice(itertools.cycle(range(k)), turn, turn + k) if i in usable)
            turn, s = (key + 1) % k, usable[key]
        for i in (i for i in range(k) if r[i] is not None):
            maps[i][r[i]] = s if maps[i].get(r[i], s) == s else "marked"
        load[s] += 1
        out.append(s)
    return out


@settings(max_examples=300, deadline=None)
@given(st.integers(2, 4), st.integers(1, 6), st.data())
def test_against_brute_force(k, slots, data):
    rows = data.draw(st.lists(st.tuples(*[st.integers(0, 5)] * k), max_size=50))
    a = Assigner(k, slots)
    assert [a.assign(r)[0] for r in rows] == brute(rows, slots)


def test_worked_examples():
    a = Assigner(2, 2)
    assert [a.assign(r) for r in ((1, 2), (2, 3), (2, 2))] == [(0, 1), (1, 1), (1, 3)]
    assert a.maps[1][2] == MARK and a.maps[0][2] == 1
    a = Assigner(2, 2)
    assert [a.assign(r)[0] for r in ((1, 2), (2, 2), (2, 3))] == [0, 0, 0]


@pytest.fixture(scope="module")
def rows(spark):
    data = [(i, i % 37, (i % 37 if i % 11 else i % 13)) for i in range(1500)]
    data += [(1500, None, 3), (1501, 4, None), (1502, None, None)]
    return spark.createDataFrame(data, "row_id long, a int, b int")


@pytest.mark.parametrize("unit", ["row", "combination"])
def test_layout_on_spark(rows, unit):
    got = assign_sequential(rows, ["a", "b"], 4, ["row_id"], unit=unit)
    laid = with_flags(apply_layout(rows, got), ["a", "b"])
    assert laid.count() == 1503
    assert all(r.violating_values == 0 for r in check_relaxed_locality(laid, ["a", "b"]).collect())
    assert all(r.split_values == 0 for r in check_value_closed(laid, ["a", "b"]).collect())
    if unit == "row":
        ordered = [(r.a, r.b) for r in rows.orderBy("row_id").collect()]
        slots = {r.row_id: r.slot for r in got.collect()}
        assert [slots[i] for i in range(len(ordered))] == brute(ordered, 4)


def test_locked_batches_are_the_sequential_method(rows):
    want = sorted(map(tuple, assign_sequential(rows, ["a", "b"], 4, ["row_id"]).collect()))
    got, state = assign_locked(rows, ["a", "b"], 4, ["row_id"], batches=5)
    assert sorted(map(tuple, got.collect())) == want and state.version == 5
    assert sum(state.sizes) == 1503 and sum(r["rows"] for r in case_counts(got, 500).collect()) == 1503
    first, held = assign_locked(rows.where("row_id < 700"), ["a", "b"], 4, ["row_id"], batches=2)
    rest, _ = assign_locked(rows.where("row_id >= 700"), ["a", "b"], 4, ["row_id"], batches=1, state=held)
    assert sorted(map(tuple, first.union(rest).collect())) == want


@pytest.mark.parametrize("retries", [1, 3])
def test_optimistic_is_a_relaxed_layout(rows, retries):
    got = assign_optimistic(rows, ["a", "b"], 4, batches=2, retries=retries)
    sizes = [r["count"] for r in got.groupBy("slot").count().collect()]
    assert len(sizes) == 4 and max(sizes) < 2 * min(sizes)
    laid = with_flags(apply_layout(rows, got), ["a", "b"])
    assert laid.count() == 1503 and all(r.violating_values == 0 for r in check_relaxed_locality(laid, ["a", "b"]).collect())


def test_empty_slots_have_no_alpha(spark):
    df = spark.createDataFrame([(0,), (0,), (2,)], "slot int")
    r = imbalance(df, 4).first()
    assert (r.alpha, r.alpha_nonempty, r.empty_slots) == (None, 2.0, 2)


def test_file_form(spark, tmp_path):
    (tmp_path / "in.csv").write_text("a,b\n1,2\n1,3\n4,2\n")
    assign_file(spark, str(tmp_path / "in.csv"), str(tmp_path / "out"), ["a", "b"], 2)
    out = spark.read.option("header", "true").csv(str(tmp_path / "out"))
    assert sorted(map(tuple, out.select("a", "b", "slot").collect())) == [("1", "2", "0"), ("1", "3", "0"), ("4", "2", "0")]


def test_no_combiner_is_local_on_both(spark):
    from mklayout.operators.baselines import layout_combined_hash, layout_surrogate

    df = spark.range(400).selectExpr("id % 20 as a", "cast(id / 20 as int) as b")
    laid = [layout_combined_hash(df, ["a", "b"], 16, 8, op) for op in ("sum", "xor", "multiply", "shift")] + [layout_surrogate(df, ["a", "b"], 8, c) for c in ("concat", "sum", "interleave")]
    for x in laid:
        assert any(r.violating_values for r in check_locality(x, ["a", "b"]).collect())
    assert not any(r.violating_values for r in check_locality(layout_surrogate(df, ["a", "b"], 8, "constant"), ["a", "b"]).collect())
    assert plan_exchanges(df.groupBy("a").count()) == 1


def test_the_plain_loop_is_the_method():
    import random

    from mklayout.operators.onepass import Assigner

    r = random.Random(3)
    values = [(f"a{r.randrange(60)}", f"b{r.randrange(60)}") for _ in range(3000)]
    values[1500:1520] = [(None, v) for _, v in values[1500:1520]]
    weights = [r.randrange(1, 5) for _ in values]
    one, all_ = Assigner(2, 7), Assigner(2, 7)
    want = [one.assign(v, w) for v, w in zip(values, weights)]
    got = [x for lo in range(0, 3000, 100) for x in all_.assign_all(values[lo : lo + 100], weights[lo : lo + 100])]
    assert got == want and (all_.sizes, all_.pointer, all_.cases, all_.maps) == (one.sizes, one.pointer, one.cases, one.maps)
    assert min(one.cases) > 0


@pytest.mark.parametrize("slots", [3, 200])
def test_quality_by_combination_is_that_of_rows(spark, slots):
    """Without the rows' layout: the same balance and rates, empty slots and NULLs included."""
    from mklayout.functions import measures
    from mklayout.operators.backmap import apply_layout
    from mklayout.operators.exceptions import with_flags
    from mklayout.operators.onepass import assign_combinations, assign_sequential, assigned_rows, combinations

    df = spark.range(900).selectExpr("id as row_id", "nullif(id * 7919 % 41, 5) as a", "id * 31 % 37 % 29 as b")
    by_units = measures.assigned_quality(assign_combinations(combinations(df, ["a", "b"], []), 2, slots), 2, slots)
    by_rows = measures.assigned_quality(assigned_rows(df, ["a", "b"], slots, []), 2, slots)
    for got, unit in ((by_units, "combination"), (by_rows, "row")):
        laid = with_flags(apply_layout(df, assign_sequential(df, ["a", "b"], slots, [], unit=unit)), ["a", "b"])
        x = measures.imbalance(laid, slots).first()
        rates = {r.key: r.percent for r in measures.exception_rates(laid, ["a", "b"]).collect()}
        assert (got["alpha"], got["alpha_nonempty"], got["empty"]) == (x.alpha, x.alpha_nonempty, x.empty_slots)
        assert got["exc"] == pytest.approx([rates["a"], rates["b"]])
