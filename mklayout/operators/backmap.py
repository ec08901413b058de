"""From graph partitions back to rows: agreed slots, conflicts, their slots, exception scopes and the layout join."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import tokenise, tokens
from ..session import staged


def exception_scope(graph: str, cut: str) -> str:
    """shared: one exception set of rows for the table; per_key: one for each key."""
    if graph not in ("row_vertex", "row_edge") or cut not in ("vertex", "edge"):
        raise ValueError((graph, cut))
    return "shared" if (graph, cut) in (("row_edge", "edge"), ("row_vertex", "vertex")) else "per_key"


def close_under_value(df: DataFrame, key: str, flag: str) -> DataFrame:
    """Flag every row of a value that has a flagged row."""
    values = df.where(flag).select(F.col(key).alias("_k")).distinct().withColumn("_f", F.lit(True))
    return df.join(values, F.col(key).eqNullSafe(F.col("_k")), "left").withColumn(flag, F.coalesce("_f", F.lit(False))).drop("_k", "_f")


def backmap_row_vertex(parts: DataFrame, df: DataFrame, slots: int, row_id: str = "row_id") -> DataFrame:
    """(row_id, slot, conflict, raw_part) from edges between rows with part; a row without an edge gets a slot by hash."""
    ends = parts.select(F.col("src").alias("row_id"), "part").union(parts.select("dst", "part"))
    agreed = ends.groupBy("row_id").agg(F.min("part").alias("lo"), F.max("part").alias("hi"))
    return _resolved(df.select(F.col(row_id).alias("row_id")).join(agreed, "row_id", "left"), slots)


def backmap_row_edge(parts: DataFrame, df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id") -> DataFrame:
    """(row_id, slot, conflict, raw_part) from weighted edges between values: a row's key pairs may disagree with three keys or more."""
    rows = tokenise(df, keys, [F.col(row_id).alias("row_id")])
    pairs = [F.struct(F.xxhash64(f"t{i}").alias("src"), F.xxhash64(f"t{j}").alias("dst")) for i, j in combinations(range(len(keys)), 2)]
    edges = rows.select("row_id", F.explode(F.array(*pairs)).alias("e")).select("row_id", "e.src", "e.dst")
    agreed = edges.join(parts.select("src", "dst", "part").dropDuplicates(["src", "dst"]), ["src", "dst"]).groupBy("row_id").agg(F.min("part").alias("lo"), F.max("part").alias("hi"), F.mode("part").alias("most"))
    return _resolved(rows.select("row_id").join(agreed, "row_id", "left"), slots)


def backmap_edge_cut(vertex_parts: DataFrame, df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id") -> DataFrame:
    """(row_id, slot, conflict, raw_part) from parts of values: a row whose values lie in several parts is cut."""
    rows = tokenise(df, keys, [F.col(row_id).alias("row_id")]).select("row_id", F.explode(F.array(*[F.xxhash64(t) for t in tokens(keys)])).alias("vid"))
    agreed = rows.join(vertex_parts, "vid").groupBy("row_id").agg(F.min("part").alias("lo"), F.max("part").alias("hi"), F.mode("part").alias("most"))
    return _resolved(df.select(F.col(row_id).alias("row_id")).join(agreed, "row_id", "left"), slots)


def _resolved(x: DataFrame, slots: int, policy: str | None = None) -> DataFrame:
    spare = F.pmod(F.xxhash64("row_id"), F.lit(slots)).cast("int")
    most = F.col("most") if "most" in x.columns and policy != "hash" else F.when(spare % 2 == 0, F.col("lo")).otherwise(F.col("hi"))
    conflict = F.coalesce(F.col("lo") != F.col("hi"), F.lit(False))
    slot = F.when(F.col("lo").isNull(), spare).when(conflict, most).otherwise(F.col("lo")).cast("int")
    return x.select("row_id", slot.alias("slot"), conflict.alias("conflict"), F.when(conflict, -(slot + 1)).otherwise(slot).alias("raw_part"))


def resolve_conflicts(slotmap: DataFrame, slots: int, policy: str = "least_loaded") -> DataFrame:
    """Physical slots of conflict rows: hash, majority (as they are), or dealt so that the lightest slots fill first."""
    if policy == "majority":
        return slotmap
    if policy == "hash":
        return slotmap.withColumn("slot", F.when(F.col("conflict"), F.pmod(F.xxhash64("row_id"), F.lit(slots)).cast("int")).otherwise(F.col("slot")))
    slotmap = staged(slotmap, "slotmap")  # read twice: for the loads, and for the result
    counts = slotmap.groupBy("slot", "conflict").agg(F.count("*").alias("n")).collect()  # at most two rows for each slot
    loads = {r.slot: r.n for r in counts if not r.conflict}
    n, conflicts = sum(r.n for r in counts), sum(r.n for r in counts if r.conflict)
    room = [max(0.0, n / slots - loads.get(s, 0)) for s in range(slots)]
    total, at, cuts = sum(room) or 1.0, 0.0, []
    for r in room[:-1]:
        at += r / total
        cuts.append(at)
    u = F.pmod(F.xxhash64("row_id"), F.lit(1 << 30)) / float(1 << 30)
    slot = sum(((u >= c).cast("int") for c in cuts), F.lit(0))
    return slotmap.withColumn("slot", F.when(F.col("conflict"), slot.cast("int")).otherwise(F.col("slot"))) if conflicts else slotmap


def aligned_slot_ids(spark, slots: int) -> list[int]:
    """INT ids that hash partitioning sends to partitions 0, 1, .. : renumbering slots with them spreads them over all partitions."""
    n, found = 8 * slots, {}
    while len(found) < slots:
        rows = spark.range(n).select(F.col("id").cast("int").alias("i")).select(F.pmod(F.hash("i"), F.lit(slots)).alias("b"), "i").groupBy("b").agg(F.min("i").alias("i")).collect()
        found, n = {r.b: r.i for r in rows}, 2 * n
    return [found[b] for b in range(slots)]


def apply_layout(df: DataFrame, slotmap: DataFrame, row_id: str = "row_id") -> DataFrame:
    """The rows with slot, and conflict if the map has it."""
    keep = [c for c in ("slot", "conflict") if c in slotmap.columns]
    return df.join(slotmap.select(F.col("row_id").alias("_rid"), *keep), F.col(row_id) == F.col("_rid")).drop("_rid")


