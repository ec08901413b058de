"""Queries over a layout: clean rows aggregate or join within their slot, only exception rows are shuffled by value."""

from __future__ import annotations

import uuid
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.backmap import aligned_slot_ids
from ..operators.exceptions import composite_flag
from ..session import configure, work_dir

#: Logical operators that both halves of a plan can repeat, and those that read a table.
NARROW = {"Project", "Filter", "SubqueryAlias", "View", "LogicalRelation", "LogicalRDD", "DataSourceV2Relation", "UnresolvedHint", "ResolvedHint"}
#: Bytes up to which a join's other side goes to every executor whole instead of being split.
SMALL_SIDE = 10 << 20


class UnsupportedShape(ValueError):
    """Something below the aggregate or join cannot be repeated on both halves of the rows."""


@dataclass
class LayoutFrame:
    """Rows with slot and x_<key>, their layout keys, and narrow operators that both halves of a plan repeat."""

    df: DataFrame
    keys: list[str]
    slots: int
    steps: list[Callable[[DataFrame], DataFrame]] = field(default_factory=list)
    table: str | None = None
    state: object = None

    def where(self, condition) -> LayoutFrame:
        return replace(self, steps=[*self.steps, lambda d: d.where(condition)])

    def withColumn(self, name: str, value: Column) -> LayoutFrame:  # noqa: N802
        if name in (*self.keys, "slot"):
            raise ValueError(f"{name} belongs to the layout")
        return replace(self, steps=[*self.steps, lambda d: d.withColumn(name, value)])

    def select(self, *columns: str) -> LayoutFrame:
        kept = ["slot", *self.keys, *[f"x_{k}" for k in self.keys]]
        return replace(self, steps=[*self.steps, lambda d: d.select(*kept, *[c for c in columns if c not in kept])])

    def through(self, step: Callable[[DataFrame], DataFrame]) -> LayoutFrame:
        """Any transformation of the rows that filters and projects only, and keeps slot, keys and flags; else UnsupportedShape."""
        base, out = operators(self.part()), step(self.part())
        wide = [name for name in (operators(out) - base) if name not in NARROW]
        lost = [c for c in ["slot", *self.keys, *[f"x_{k}" for k in self.keys]] if c not in out.columns]
        if wide or lost:
            raise UnsupportedShape(f"below a split: {sorted(wide)}, without {lost}")
        return replace(self, steps=[*self.steps, step])

    def part(self, flag: Column | None = None) -> DataFrame:
        out = self.df if flag is None else self.df.where(flag)
        for s in self.steps:
            out = s(out)
        return out

    def halves(self, group: list[str]) -> tuple[DataFrame, DataFrame, list[str]] | None:
        """(clean rows, exception rows, layout keys in the group), or None if the group holds none."""
        local = [k for k in group if k in self.keys]
        if not local:
            return None
        flag = composite_flag([f"x_{k}" for k in local])
        return self.part(~flag), self.part(flag), local


def operators(df: DataFrame) -> Counter:
    """Names and numbers of the logical plan's operators."""
    found, todo = Counter(), [df._jdf.queryExecution().analyzed()]
    while todo:
        node = todo.pop()
        found[node.nodeName()] += 1
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return found


def drop_layout(frame: LayoutFrame) -> None:
    """Forget a stored layout and delete its files."""
    if frame.table:
        from ..session import delete_path

        spark = frame.df.sparkSession
        spark.sql(f"DROP TABLE IF EXISTS {frame.table}")
        delete_path(spark, f"{work_dir(spark)}/{frame.table}")


def write_layout(frame: LayoutFrame, name: str | None = None) -> LayoutFrame:
    """Store as a bucketed table, a bucket for each slot, sorted by flags so that either half skips row groups."""
    df, spark = frame.part(), frame.df.sparkSession
    name = name or f"layout_{uuid.uuid4().hex}"
    ids = aligned_slot_ids(spark, frame.slots)
    numbered = df.withColumn("slot", F.element_at(F.array(*[F.lit(i) for i in ids]), F.col("slot") + 1).cast("int"))
    flags = [f"x_{k}" for k in frame.keys]
    numbered.repartition(frame.slots, "slot").write.format("parquet").bucketBy(frame.slots, "slot").sortBy(*flags).option("path", f"{work_dir(spark)}/{name}").saveAsTable(name)
    return LayoutFrame(spark.table(name), frame.keys, frame.slots, table=name, state=frame.state)


def agg_any(frame: LayoutFrame, step: Callable[[DataFrame], DataFrame], group: list[str], aggs: list[Column]) -> DataFrame:
    """The aggregate over step's rows: split where step only filters and projects, else the plain plan.

    Only the lowest aggregate or join of a query is split, so a step that joins or aggregates itself gets the plain plan above it.
    """
    try:
        return agg_split(frame.through(step), group, aggs)
    except UnsupportedShape:
        return step(frame.part()).groupBy(*group).agg(*aggs)


def agg_split(frame: LayoutFrame, group: list[str], aggs: list[Column], phase: int = 2) -> DataFrame:
    """The aggregate by group, exact for every aggregate: a value's rows are all in one half.

    Clean rows group by (slot, group), which slot partitioning already satisfies; exceptions are shuffled as rows
    (phase 1) or as partial groups (phase 2). A group without a layout key gets the plain plan.
    """
    halves = frame.halves(group)
    if halves is None:
        return frame.part().groupBy(*group).agg(*aggs)
    clean, odd, _ = halves
    if phase == 1:
        odd = odd.repartition(*group)
    done = clean.groupBy("slot", *group).agg(*aggs).drop("slot")
    return done.unionByName(odd.groupBy(*group).agg(*aggs))


def agg_split_explicit(frame: LayoutFrame, group: list[str], sums: dict[str, str], counts: str = "n", means: dict[str, str] | None = None) -> DataFrame:
    """Sums, a count and means by hand: clean rows aggregate at once, exceptions to mergeable states by slot, which are shuffled and merged."""
    means = means or {}
    final = [F.sum(c).alias(n) for n, c in sums.items()] + [F.count("*").alias(counts)] + [(F.sum(c) / F.count(c)).alias(n) for n, c in means.items()]
    halves = frame.halves(group)
    if halves is None:
        return frame.part().groupBy(*group).agg(*final)
    clean, odd, _ = halves
    states = [F.sum(c).alias(f"_s_{n}") for n, c in sums.items()] + [F.count("*").alias("_n")]
    for n, c in means.items():
        states += [F.sum(c).alias(f"_m_{n}"), F.count(c).alias(f"_c_{n}")]
    merged = [F.sum(f"_s_{n}").alias(n) for n in sums] + [F.sum("_n").alias(counts)] + [(F.sum(f"_m_{n}") / F.sum(f"_c_{n}")).alias(n) for n in means]
    partial = odd.groupBy("slot", *group).agg(*states).drop("slot").groupBy(*group).agg(*merged)
    return clean.groupBy("slot", *group).agg(*final).drop("slot").unionByName(partial)


def grouping_sets_split(frame: LayoutFrame, sets: list[list[str]], columns: list[str], aggs: list[Column]) -> DataFrame:
    """Grouping sets as one split aggregate each: the native operator would expand every row and shuffle it."""
    out = None
    for group in sets:
        one = agg_split(frame, group, aggs) if group else frame.part().agg(*aggs)
        kinds = frame.part().schema
        one = one.select(*[F.col(c) if c in group else F.lit(None).cast(kinds[c].dataType).alias(c) for c in columns], *[c for c in one.columns if c not in columns])
        out = one if out is None else out.unionByName(one)
    return out


def rollup_split(frame: LayoutFrame, columns: list[str], aggs: list[Column]) -> DataFrame:
    return grouping_sets_split(frame, [columns[:i] for i in range(len(columns), -1, -1)], columns, aggs)


def cube_split(frame: LayoutFrame, columns: list[str], aggs: list[Column]) -> DataFrame:
    sets = [[c for j, c in enumerate(columns) if m >> j & 1] for m in range(1 << len(columns))]
    return grouping_sets_split(frame, sets, columns, aggs)


def layout_stats(frame: LayoutFrame, group: list[str], row_bytes: int = 40, group_bytes: int = 24) -> dict:
    """What choose_agg_plan needs, from one pass over the layout: rows, groups, slots, share of exceptions and imbalance."""
    flag = composite_flag([f"x_{k}" for k in group if k in frame.keys])
    by_slot = frame.part().groupBy("slot").agg(F.count("*").alias("n"), F.count_if(flag).alias("x")).agg(F.sum("n").alias("n"), F.sum("x").alias("x"), (F.max("n") / F.min("n")).alias("alpha")).first()
    groups = frame.part().agg(F.approx_count_distinct(F.struct(*group))).first()[0]
    return {"rows": by_slot.n or 0, "row_bytes": row_bytes, "groups": groups, "group_bytes": group_bytes, "slots": frame.slots, "exc": (by_slot.x or 0) / max(1, by_slot.n or 0), "alpha": by_slot.alpha or 1.0}


def choose_agg_plan(rows: int, row_bytes: int, groups: int, group_bytes: int, slots: int, exc: float, alpha: float = 1.0) -> dict[str, float]:
    """Estimated bytes moved or re-read by each plan; the least is the choice. A split reads its input twice; imbalance lengthens its clean half."""
    two = lambda n, g: min(n, slots * g) * group_bytes
    overhead = 0.05 * rows * row_bytes * (1 + (alpha - 1) / 4)
    return {"plain_one_phase": rows * row_bytes, "plain_two_phase": two(rows, groups), "split_one_phase": exc * rows * row_bytes + overhead, "split_two_phase": two(exc * rows, exc * groups) + overhead}


def agg_auto(frame: LayoutFrame, group: list[str], aggs: list[Column], stats: dict | None = None) -> DataFrame:
    """The cheapest of the four plans by choose_agg_plan; statistics come from the layout unless given."""
    if not frame.halves(group):
        return frame.part().groupBy(*group).agg(*aggs)
    costs = choose_agg_plan(**(stats or layout_stats(frame, group)))
    best = min(costs, key=costs.get)
    if best == "plain_two_phase":
        return frame.part().groupBy(*group).agg(*aggs)
    if best == "plain_one_phase":
        return frame.part().repartition(*group).groupBy(*group).agg(*aggs)
    return agg_split(frame, group, aggs, 1 if best == "split_one_phase" else 2)


def explain_choice(spark, stats: dict) -> DataFrame:
    costs = choose_agg_plan(**stats)
    best = min(costs, key=costs.get)
    return spark.createDataFrame([(p, float(c), p == best) for p, c in costs.items()], "plan string, est_bytes double, chosen boolean")


def derive_dimension_layout(dim: DataFrame, pk: str, frame: LayoutFrame, fk: str) -> LayoutFrame:
    """The dimension's rows at their foreign key's slot; exceptional keys flagged; keys that the fact lacks by hash."""
    at = frame.df.where(~F.col(f"x_{fk}")).select(F.col(fk).alias("_v"), F.col("slot").alias("_s")).distinct()
    odd = frame.df.where(F.col(f"x_{fk}")).select(F.col(fk).alias("_w"), F.lit(True).alias("_x")).distinct()
    out = dim.join(at, F.col(pk) == F.col("_v"), "left").join(odd, F.col(pk) == F.col("_w"), "left")
    out = out.withColumn("slot", F.coalesce("_s", F.pmod(F.hash(pk), F.lit(frame.slots))).cast("int")).withColumn(f"x_{pk}", F.coalesce("_x", F.lit(False)))
    return LayoutFrame(out.drop("_v", "_s", "_w", "_x"), [pk], frame.slots)


class SharedDimensions:
    """A dimension follows one fact, the first to claim it; another fact's join repartitions it."""

    def __init__(self):
        self.owner: dict[str, str] = {}

    def claim(self, dimension: str, fact: str) -> bool:
        return self.owner.setdefault(dimension, fact) == fact

    def join(self, dimension: str, dim: LayoutFrame, name: str, fact: LayoutFrame, fk: str, pk: str, how: str = "inner") -> DataFrame:
        """fact join dim: split for the owner, by value for any other fact."""
        if self.claim(dimension, name):
            return join_split(fact, dim, fk, pk, how)
        plain = lambda fr: fr.part().drop("slot", *[f"x_{k}" for k in fr.keys])
        return plain(fact).join(plain(dim), F.col(fk) == F.col(pk), how)


def estimated_bytes(df: DataFrame) -> int:
    """The optimiser's estimate of a relation's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def join_any(fact: LayoutFrame, dim: DataFrame, fk: str, pk: str, how: str = "inner", small: int = SMALL_SIDE) -> DataFrame:
    """fact join dim: a side of at most small bytes goes whole to every executor, a larger one follows the fact's slots."""
    if how in ("inner", "left", "left_semi", "left_anti") and estimated_bytes(dim) <= small:
        rows = fact.part().drop("slot", *[f"x_{k}" for k in fact.keys])
        return rows.join(F.broadcast(dim), F.col(fk) == F.col(pk), how)
    return join_split(fact, derive_dimension_layout(dim, pk, fact, fk), fk, pk, how)


def join_split(fact: LayoutFrame, dim: LayoutFrame, fk: str, pk: str, how: str = "inner") -> DataFrame:
    """fact join dim on fk = pk, exact for inner, left, right, full, semi and anti: both sides are split by one value set.

    Clean halves join on (slot, key): with both stored by slot they need no exchange (see session.configure); exception
    halves join by value. The dimension must be derived from this fact. NULL keys follow their flags and match nothing.
    """
    configure(fact.df.sparkSession)
    d = dim.part().withColumnRenamed("slot", "_dslot").withColumnRenamed(f"x_{pk}", "_dx")
    f = fact.part().withColumnRenamed(f"x_{fk}", "_fx")
    same = (F.col(fk) == F.col(pk)) if fk != pk else None
    clean_f, clean_d, odd_f, odd_d = f.where("not _fx"), d.where("not _dx"), f.where("_fx"), d.where("_dx")
    if same is None:
        raise ValueError("rename one of the keys")
    a = clean_f.join(clean_d, (F.col("slot") == F.col("_dslot")) & same, how)
    b = odd_f.join(odd_d, same, how)
    drop = ["slot", "_dslot", "_fx", "_dx", *[f"x_{k}" for k in fact.keys]]
    return a.unionByName(b).drop(*drop)


def join_fact_fact(left: LayoutFrame, right: LayoutFrame, lk: str, rk: str) -> DataFrame:
    """Inner join of two layouts of their own: a value clean in both and at one slot joins there, any other by value."""
    spots = lambda fr, k, n: fr.df.where(~F.col(f"x_{k}")).select(F.col(k).alias(f"_{n}"), F.col("slot").alias(f"_{n}s")).distinct()
    agreed = spots(left, lk, "l").join(spots(right, rk, "r"), (F.col("_l") == F.col("_r")) & (F.col("_ls") == F.col("_rs"))).select(F.col("_l").alias("_v"), F.lit(True).alias("_ok"))
    mark = lambda fr, k: fr.part().drop(*[f"x_{x}" for x in fr.keys]).join(agreed, F.col(k) == F.col("_v"), "left").drop("_v")
    a, b = mark(left, lk), mark(right, rk).withColumnRenamed("slot", "_rslot").withColumnRenamed("_ok", "_rok")
    same = F.col(lk) == F.col(rk)
    near = a.where("_ok").join(b.where("_rok"), (F.col("slot") == F.col("_rslot")) & same)
    far = a.where("_ok is null").join(b.where("_rok is null"), same)
    return near.unionByName(far).drop("slot", "_rslot", "_ok", "_rok")


def window_split(frame: LayoutFrame, key: str, order: list, columns: dict[str, Callable]) -> DataFrame:
    """columns[name](window) over partitions of a layout key; clean rows need no exchange."""
    if key not in frame.keys:
        out = frame.part()
        w = Window.partitionBy(key).orderBy(*order)
        return out.select("*", *[f(w).alias(n) for n, f in columns.items()]).drop("slot", *[f"x_{k}" for k in frame.keys])
    clean, odd, _ = frame.halves([key])
    make = lambda d, w: d.select("*", *[f(w).alias(n) for n, f in columns.items()])
    out = make(clean, Window.partitionBy("slot", key).orderBy(*order)).unionByName(make(odd, Window.partitionBy(key).orderBy(*order)))
    return out.drop("slot", *[f"x_{k}" for k in frame.keys])


def topk_split(frame: LayoutFrame, key: str, order: list, k: int) -> DataFrame:
    return window_split(frame, key, order, {"_rank": lambda w: F.row_number().over(w)}).where(F.col("_rank") <= k).drop("_rank")


def distinct_split(frame: LayoutFrame, columns: list[str]) -> DataFrame:
    return agg_split(frame, columns, [F.count("*").alias("_n")]).drop("_n")


def sql_split(frame: LayoutFrame, group: list[str], select: str, view: str) -> str:
    """SQL text of the split aggregate over a temporary view of the layout, which the caller names and drops; select lists the aggregates."""
    local = [k for k in group if k in frame.keys]
    frame.part().createOrReplaceTempView(view)
    g, flag = ", ".join(group), " AND ".join(f"x_{k}" for k in local)
    if not local:
        return f"SELECT {g}, {select} FROM {view} GROUP BY {g}"
    return f"SELECT {g}, {select} FROM {view} WHERE NOT ({flag}) GROUP BY slot, {g} UNION ALL SELECT {g}, {select} FROM {view} WHERE {flag} GROUP BY {g}"
