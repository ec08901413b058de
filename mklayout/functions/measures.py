"""Checks and measures of layouts: locality, closure, balance, exceptions, correlation, graph sizes, robustness."""

from __future__ import annotations

import re
import statistics
import time
from concurrent.futures import ThreadPoolExecutor
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def spans(df: DataFrame, key: str, slot: str = "slot") -> DataFrame:
    """A row for each value: least and greatest slot and rows. Two extremes tell whether it spans slots; no distinct count."""
    return df.groupBy(key).agg(F.min(slot).alias("_lo"), F.max(slot).alias("_hi"), F.count("*").alias("_rows"))


def _stack(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def check_locality(df: DataFrame, keys: list[str], slot: str = "slot") -> DataFrame:
    """(key, violating_values, violating_rows): values whose rows lie in several slots."""
    return _stack([spans(df, k, slot).agg(F.count_if(F.col("_lo") != F.col("_hi")).alias("violating_values"), F.coalesce(F.sum(F.when(F.col("_lo") != F.col("_hi"), F.col("_rows"))), F.lit(0)).alias("violating_rows")).select(F.lit(k).alias("key"), "violating_values", "violating_rows") for k in keys])


def check_relaxed_locality(df: DataFrame, keys: list[str], slot: str = "slot") -> DataFrame:
    """As check_locality, on the rows outside each key's exception set."""
    return _stack([check_locality(df.where(~F.col(f"x_{k}")), [k], slot) for k in keys])


def check_value_closed(df: DataFrame, keys: list[str]) -> DataFrame:
    """(key, split_values): values with some rows in and some out of the exception set."""
    return _stack([df.groupBy(k).agg(F.min(f"x_{k}").alias("_lo"), F.max(f"x_{k}").alias("_hi")).agg(F.count_if(F.col("_lo") != F.col("_hi")).alias("split_values")).select(F.lit(k).alias("key"), "split_values") for k in keys])


def local_keys(layout_keys: list[str], group: list[str]) -> bool:
    """A layout local on one of the grouping columns is local on all of them together."""
    return bool(set(layout_keys) & set(group))


def slot_sizes(df: DataFrame, slots: int, slot: str = "slot") -> DataFrame:
    every = df.sparkSession.range(slots).select(F.col("id").cast("int").alias("slot"))
    return every.join(F.broadcast(df.groupBy(F.col(slot).alias("slot")).agg(F.count("*").alias("rows"))), "slot", "left").fillna(0, ["rows"])


def imbalance(df: DataFrame, slots: int, slot: str = "slot") -> DataFrame:
    """(alpha: largest by smallest slot, NULL if one is empty; alpha_nonempty; empty_slots; load_factor: largest by mean)."""
    full = F.when(F.col("rows") > 0, F.col("rows"))
    return slot_sizes(df, slots, slot).agg(
        F.when(F.min("rows") > 0, F.max("rows") / F.min("rows")).alias("alpha"),
        (F.max("rows") / F.min(full)).alias("alpha_nonempty"),
        F.count_if(F.col("rows") == 0).alias("empty_slots"),
        (F.max("rows") / F.avg("rows")).alias("load_factor"),
    )


def check_partition(before: DataFrame, after: DataFrame, row_id: str = "row_id") -> DataFrame:
    """(lost, doubled): rows of the input missing from the layout, and rows in it more than once."""
    a = before.groupBy(row_id).agg(F.lit(1).alias("a"))
    b = after.groupBy(row_id).agg(F.count("*").alias("b"))
    return a.join(b, row_id, "full").agg(F.count_if(F.col("b").isNull()).alias("lost"), F.count_if((F.col("b") > 1) | F.col("a").isNull()).alias("doubled"))


def exception_rates(df: DataFrame, keys: list[str]) -> DataFrame:
    """(key, percent of the rows that are exceptions for it)."""
    one = df.agg(*[(100.0 * F.avg(F.col(f"x_{k}").cast("int"))).alias(k) for k in keys])
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("key"), F.col(k).alias("percent")) for k in keys])).alias("r")).select("r.key", "r.percent")


def assigned_quality(assigned: DataFrame, k: int, slots: int) -> dict:
    """Balance and exception rates of a layout given by (t0, .., slot, [n: rows of the combination]), without its rows.

    All rows of a value that spans slots are exceptions, so counts by value and slot are enough: alpha (NULL if a slot
    is empty), alpha_nonempty, empty, and exc, the percentage for each key.
    """
    n = F.sum("n") if "n" in assigned.columns else F.count("*")
    cells = assigned.groupBy("slot").agg(n.alias("n")).collect()  # a row for each slot
    loads, rows = [r.n for r in cells], sum(r.n for r in cells)
    exc = []
    for i in range(k):
        spread = assigned.groupBy(f"t{i}").agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"), n.alias("n")).where("lo <> hi")
        exc.append(100.0 * ((spread.agg(F.sum("n")).first()[0] or 0) / rows) if rows else None)
    full = [x for x in loads if x]
    return {"alpha": max(full) / min(full) if len(full) == slots else None, "alpha_nonempty": max(full) / min(full) if full else None, "empty": slots - len(full), "exc": exc}


def at_once(jobs: list, workers: int = 4) -> list:
    """Results of functions that run Spark jobs, several at a time: tasks of one-task methods run side by side."""
    with ThreadPoolExecutor(workers) as pool:
        return [f.result() for f in [pool.submit(job) for job in jobs]]


def cramers_v(df: DataFrame, a: str, b: str, corrected: bool = False) -> DataFrame:
    """(a, b, v): symmetric association of two columns, from non-empty cells only: chi2 / n = sum n_ab^2 / (n_a n_b) - 1."""
    cells = df.groupBy(F.col(a).alias("va"), F.col(b).alias("vb")).agg(F.count("*").alias("n_ab"))
    ra = cells.groupBy(F.col("va").alias("wa")).agg(F.sum("n_ab").alias("n_a"))
    rb = cells.groupBy(F.col("vb").alias("wb")).agg(F.sum("n_ab").alias("n_b"))
    joined = cells.join(ra, F.col("va").eqNullSafe(F.col("wa"))).join(rb, F.col("vb").eqNullSafe(F.col("wb")))
    phi = joined.agg((F.sum(F.col("n_ab") * F.col("n_ab") / (F.col("n_a") * F.col("n_b"))) - 1).alias("phi"), F.sum("n_ab").alias("n"))
    sizes = ra.agg(F.count("*").alias("r")).crossJoin(rb.agg(F.count("*").alias("c")))  # two single rows
    x = phi.crossJoin(sizes)
    if corrected:
        p = F.greatest(F.lit(0.0), F.col("phi") - (F.col("r") - 1) * (F.col("c") - 1) / (F.col("n") - 1))
        side = lambda s: F.col(s) - (F.col(s) - 1) * (F.col(s) - 1) / (F.col("n") - 1)
        v = F.sqrt(p / F.least(side("r") - 1, side("c") - 1))
    else:
        v = F.when(F.least("r", "c") > 1, F.sqrt(F.greatest(F.lit(0.0), F.col("phi")) / (F.least("r", "c") - 1))).otherwise(F.lit(0.0))
    return x.select(F.lit(a).alias("a"), F.lit(b).alias("b"), v.alias("v"))


def cramers_matrix(df: DataFrame, columns: list[str], corrected: bool = False) -> DataFrame:
    return _stack([cramers_v(df, a, b, corrected) for a, b in combinations(columns, 2)])


def key_profile(df: DataFrame, columns: list[str], exact: bool = True) -> DataFrame:
    """(key, values, largest, mean_degree)."""
    def one(c):
        d = df.groupBy(F.col(c).alias("v")).agg(F.count("*").alias("n"))
        return d.agg(F.count("*").alias("values"), F.max("n").alias("largest"), F.avg("n").alias("mean_degree")).select(F.lit(c).alias("key"), "values", "largest", "mean_degree")

    if not exact:
        wide = df.agg(*[F.approx_count_distinct(c).alias(c) for c in columns])
        return wide.select(F.explode(F.array(*[F.struct(F.lit(c).alias("key"), F.col(c).alias("values")) for c in columns])).alias("r")).select("r.*")
    return _stack([one(c) for c in columns])


def value_spread(df: DataFrame, first: str, second: str, parts: int, bucket=None) -> DataFrame:
    """Share of second-key values found in exactly one, and in all, parts of the first key."""
    part = bucket(first, parts) if bucket else F.pmod(F.hash(first), F.lit(parts))
    d = df.select(F.col(second).alias("v"), part.alias("p")).distinct().groupBy("v").agg(F.count("*").alias("n"))
    return d.agg((100.0 * F.count_if(F.col("n") == 1) / F.count("*")).alias("in_one"), (100.0 * F.count_if(F.col("n") == parts) / F.count("*")).alias("in_all"))


def subslot_count(cores: int, keys: int) -> int:
    """Sub-slots of a hierarchical layout that keeps every core busy on every key."""
    return cores**keys


def responsibility_moves(parts: list[int], owners: int) -> float:
    """Share of a two-level layout's sub-slots whose owner changes when the query's key does: sub-slot (i, j) belongs to i mod owners, then to j mod owners."""
    a, b = parts
    return sum(i % owners != j % owners for i in range(a) for j in range(b)) / (a * b)


def graph_bounds(n: int, distinct: list[int]) -> dict[str, int]:
    """Bounds of both graphs' sizes for n rows and the keys' numbers of values."""
    k = len(distinct)
    return {"row_vertex_v": n, "row_vertex_e_max": k * n * (n - 1) // 2, "row_vertex_weighted_e_max": n * (n - 1) // 2, "row_edge_v": sum(distinct), "row_edge_e": n * k * (k - 1) // 2}


def graph_size(edges: DataFrame) -> DataFrame:
    return edges.agg(F.count("*").alias("edges")).crossJoin(edges.select("src").union(edges.select("dst")).distinct().agg(F.count("*").alias("vertices")))


def replication_factor(parts: DataFrame) -> DataFrame:
    """Copies of vertices by vertices in a vertex cut."""
    v = parts.select(F.col("src").alias("v"), "part").union(parts.select("dst", "part")).distinct()
    return v.agg((F.count("*") / F.count_distinct("v")).alias("replication"))


def plan_exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan."""
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|single|round|rebal)", df._jdf.queryExecution().executedPlan().toString()))


def shuffled(df: DataFrame) -> dict[str, int]:
    """Run df and add up its shuffles: exchanges, rows and bytes written to them."""
    execution = df._jdf.queryExecution()
    execution.toRdd().count()
    total = {"exchanges": 0, "rows": 0, "bytes": 0}
    todo = [execution.executedPlan()]
    while todo:
        node = todo.pop()
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
        elif name.endswith("QueryStageExec"):
            todo.append(node.plan())
        elif name != "ReusedExchangeExec":
            if name == "ShuffleExchangeExec":
                total["exchanges"] += 1
                total["rows"] += node.metrics().apply("shuffleRecordsWritten").value()
                total["bytes"] += node.metrics().apply("shuffleBytesWritten").value()
            children = node.children()
            todo += [children.apply(i) for i in range(children.size())]
    return total


def median_runs(fn, runs: int = 3):
    """Median of a number that fn returns over some runs."""
    return statistics.median(fn() for _ in range(runs))


def query_seconds(df: DataFrame) -> float:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def robustness(times: dict[str, dict[str, float]]) -> dict[str, dict[str, float]]:
    """times[layout][query] -> for each layout its largest and mean slowdown against each query's best layout."""
    queries = sorted({q for t in times.values() for q in t})
    best = {q: min(t[q] for t in times.values()) for q in queries}
    slow = {name: [t[q] / best[q] for q in queries] for name, t in times.items()}
    return {name: {"max": max(x), "mean": sum(x) / len(x)} for name, x in slow.items()}


def storage_ratio(sizes: dict[str, int], base: str) -> float:
    return sum(sizes.values()) / sizes[base]


def stage_timer():
    """A dict of seconds and a function that runs a step under a name."""
    seconds: dict[str, float] = {}

    def step(name, fn):
        t = time.perf_counter()
        out = fn()
        seconds[name] = seconds.get(name, 0.0) + time.perf_counter() - t
        return out

    return seconds, step
