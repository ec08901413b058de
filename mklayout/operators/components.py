"""Connected groups of rows that share key values: closure from seeds, large-star and small-star, and their packing."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import linking, tokenise, tokens
from ..session import staged


def closure_components(df: DataFrame, keys: list[str], row_id: str = "row_id", max_rounds: int = 10_000, exclude: dict[str, list] | None = None) -> DataFrame:
    """(row_id, group): from the least ungrouped row, add rows that share a value until none is added, then start again.

    The reference form, for small tables: a round for each step of each group. group is the least row id. Values in
    exclude link nothing.
    """
    rows = staged(_freed(df, keys, row_id, exclude), "closure")
    names, out, rounds = tokens(keys), [], 0
    left = rows
    while (seed := left.agg(F.min("row_id")).first()[0]) is not None:
        group = left.where(F.col("row_id") == seed)
        size = 1
        while True:
            rounds += 1
            if rounds > max_rounds:
                raise RuntimeError("closure did not settle")
            grown = group
            for t in names:
                grown = grown.union(left.join(group.select(t).where(F.col(t).isNotNull()).distinct(), t, "left_semi").select(rows.columns))
            group = staged(grown.distinct(), "closure")
            if (n := group.count()) == size:
                break
            size = n
        out.append(group.select("row_id", F.lit(seed).alias("group")))
        left = staged(left.join(group, "row_id", "left_anti"), "closure")
    if not out:
        return rows.select("row_id", F.col("row_id").alias("group"))
    total = out[0]
    for o in out[1:]:
        total = total.union(o)
    return total


def _freed(df: DataFrame, keys: list[str], row_id: str, exclude: dict[str, list] | None) -> DataFrame:
    rows = tokenise(df, keys, [F.col(row_id).alias("row_id")]).select("row_id", *[linking(i).alias(f"t{i}") for i in range(len(keys))])
    for k, values in (exclude or {}).items():
        i = keys.index(k)
        free = df.select(F.col(row_id).alias("row_id"), F.col(k).isin(values).alias("free"))
        rows = rows.join(free, "row_id").withColumn(f"t{i}", F.when(~F.coalesce("free", F.lit(False)), F.col(f"t{i}"))).drop("free")
    return rows


def connected_components(edges: DataFrame, method: str = "star", max_rounds: int = 100) -> DataFrame:
    """edges(src, dst) -> (vertex, component: its least vertex). star: O(log^2) rounds; min_label: as many as the diameter."""
    both = lambda e: e.select("src", "dst").union(e.select("dst", "src")).toDF("v", "u")
    digest = lambda d: tuple(d.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64(*d.columns).cast("decimal(38,0)")), F.lit(0))).first())
    if method == "min_label":
        pairs = staged(both(edges).distinct(), "pairs")
        label = staged(pairs.groupBy("v").agg(F.least("v", F.min("u")).alias("component")), "labels")
        seen = digest(label)
        for _ in range(max_rounds):
            near = pairs.join(label.withColumnRenamed("v", "u"), "u").groupBy("v").agg(F.min("component").alias("c"))
            after = staged(label.join(near, "v").select("v", F.least("component", "c").alias("component")), "labels")
            now = digest(after)
            if now == seen:
                return label.withColumnRenamed("v", "vertex")
            label, seen = after, now
        raise RuntimeError("labels did not settle")
    now = staged(edges.where("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct(), "stars")
    seen = digest(now)
    for _ in range(max_rounds):
        pairs = both(now)
        low = pairs.groupBy("v").agg(F.least("v", F.min("u")).alias("low"))
        large = pairs.where("u > v").join(low, "v").select(F.col("u").alias("src"), F.col("low").alias("dst")).distinct()
        least = large.groupBy("src").agg(F.min("dst").alias("low"))
        small = large.join(least, "src").select(F.col("dst").alias("src"), F.col("low").alias("dst")).union(least.select("src", F.col("low").alias("dst"))).where("src <> dst").distinct()
        after = staged(small, "stars")
        settled = digest(after)
        if settled == seen:
            break
        now, seen = after, settled
    else:
        raise RuntimeError("stars did not settle")
    loops = edges.select(F.col("src").alias("vertex")).union(edges.select("dst")).distinct().join(now.select(F.col("src").alias("vertex")), "vertex", "left_anti").select("vertex", F.col("vertex").alias("component"))
    return now.select(F.col("src").alias("vertex"), F.col("dst").alias("component")).union(loops)


def row_components(df: DataFrame, keys: list[str], row_id: str = "row_id", exclude: dict[str, list] | None = None, method: str = "star") -> DataFrame:
    """(row_id, component) at scale: components of the graph on key values, then each row takes its first linked value's."""
    rows = staged(_freed(df, keys, row_id, exclude), "tokens")
    vids = [F.when(F.col(t).isNotNull(), F.xxhash64(t)) for t in tokens(keys)]
    first = F.coalesce(*vids, F.xxhash64(F.lit("row"), "row_id"))
    links = [rows.select(first.alias("src"), F.coalesce(v, first).alias("dst")) for v in vids]
    edges = links[0]
    for e in links[1:]:
        edges = edges.union(e)
    comp = connected_components(edges.distinct(), method)
    return rows.select("row_id", first.alias("vertex")).join(comp, "vertex").select("row_id", "component")


def component_sizes(comp: DataFrame) -> DataFrame:
    return comp.groupBy("component").agg(F.count("*").alias("rows"), F.min("row_id").alias("group"))


def pack_components(sizes: DataFrame, slots: int, head: int = 100_000) -> DataFrame:
    """(component, slot): the head largest longest-first onto the lightest slot (on the driver, a bounded list), the rest by hash."""
    big = sizes.orderBy(F.desc("rows"), "component").limit(head).collect()
    load, chosen = [(0, s) for s in range(slots)], []
    for r in big:
        rows, s = load[0]
        heapq.heapreplace(load, (rows + r["rows"], s))
        chosen.append((r["component"], s))
    packed = sizes.sparkSession.createDataFrame(chosen, "component long, slot int")
    return sizes.join(F.broadcast(packed), "component", "left").select("component", F.coalesce("slot", F.pmod(F.xxhash64("component"), F.lit(slots)).cast("int")).alias("slot"))


def layout_components(df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id") -> DataFrame:
    """(row_id, slot) of whole natural components: exact locality on every key."""
    comp = staged(row_components(df, keys, row_id), "components")
    return comp.join(pack_components(component_sizes(comp), slots), "component").select("row_id", "slot")
