"""Baselines: single-key, surrogate, combined, hierarchical and replicated layouts, and plain query plans."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import with_row_id


def layout_random(df: DataFrame, slots: int, row_id: str, seed: int = 0) -> DataFrame:
    """A hash of row id and seed, not rand(): a task that runs again gives the same slot."""
    return df.withColumn("slot", F.pmod(F.xxhash64(F.col(row_id), F.lit(seed)), F.lit(slots)).cast("int"))


def layout_round_robin(df: DataFrame, slots: int, order: list[str]) -> DataFrame:
    return with_row_id(df, order, "_r").withColumn("slot", (F.col("_r") % slots).cast("int")).drop("_r")


def layout_range(df: DataFrame, key: str, slots: int, cuts: list | None = None) -> DataFrame:
    """Slots from cut points of the key (its quantiles unless given); NULL goes to slot 0."""
    if cuts is None:
        got = df.agg(F.percentile_approx(key, [i / slots for i in range(1, slots)], 10_000)).first()[0] if slots > 1 else []
        cuts = sorted(set(got or []))
    slot = sum((F.coalesce(F.col(key) > F.lit(c), F.lit(False)).cast("int") for c in cuts), F.lit(0))
    return df.withColumn("slot", slot.cast("int"))


def hash_slot(key: str | Column, slots: int) -> Column:
    return F.pmod(F.hash(key), F.lit(slots)).cast("int")


def layout_hash(df: DataFrame, key: str, slots: int) -> DataFrame:
    return df.withColumn("slot", hash_slot(key, slots))


def layout_modulo(df: DataFrame, key: str, slots: int) -> DataFrame:
    """Hash layout of an integer key whose hash is the value itself: the same slots in any SQL system."""
    return df.withColumn("slot", F.pmod(F.col(key), F.lit(slots)).cast("int"))


def surrogate(keys: list[str], combine: str = "concat") -> Column:
    """One value from several: concat with lengths, interleaved bits of hashes, sum of hashes, or a constant."""
    if combine == "concat":
        text = [F.coalesce(F.col(k).cast("string"), F.lit("\0")) for k in keys]
        return F.concat(*[x for t in text for x in (F.length(t).cast("string"), F.lit(":"), t)])
    if combine == "constant":
        return F.lit(0)
    hashes = [F.hash(k).cast("long") for k in keys]
    if combine == "sum":
        return sum(hashes[1:], hashes[0])
    if combine == "interleave":
        bits = [F.shiftleft(F.shiftright(h, b).bitwiseAND(F.lit(1)), b * len(keys) + i) for i, h in enumerate(hashes) for b in range(60 // len(keys))]
        return sum(bits[1:], bits[0])
    raise ValueError(combine)


def layout_surrogate(df: DataFrame, keys: list[str], slots: int, combine: str = "concat") -> DataFrame:
    return df.withColumn("slot", hash_slot(surrogate(keys, combine), slots))


def layout_combined_hash(df: DataFrame, keys: list[str], m: int, slots: int, op: str = "sum", of=None) -> DataFrame:
    """Each key into m, combined, then modulo the slots. op: sum, xor, multiply, shift."""
    parts = [(of(k, m) if of else hash_slot(k, m)).cast("long") for k in keys]
    x = parts[0]
    for p in parts[1:]:
        x = {"sum": x + p, "xor": x.bitwiseXOR(p), "multiply": (x + 1) * (p + 1), "shift": F.shiftleft(x, 5) + p}[op]
    return df.withColumn("slot", F.pmod(x, F.lit(slots)).cast("int"))


def layout_hierarchical(df: DataFrame, keys: list[str], parts: list[int], of=None) -> DataFrame:
    """Columns s1, s2, .. and their mixed-radix slot."""
    slot = F.lit(0)
    for i, (k, n) in enumerate(zip(keys, parts, strict=True), 1):
        df = df.withColumn(f"s{i}", (of(k, n) if of else hash_slot(k, n)).cast("int"))
        slot = slot * n + F.col(f"s{i}")
    return df.withColumn("slot", slot.cast("int"))


def hierarchical_view(df: DataFrame, level: int, key: str, aggs: list[Column]) -> DataFrame:
    """Aggregate on the key of a level: its values lie in the sub-slots of one s<level>."""
    return df.groupBy(f"s{level}", key).agg(*aggs).drop(f"s{level}")


def pack_subslots(sizes: dict[int, int], slots: int, strategy: str = "lpt") -> dict[int, int]:
    """Sub-slots to slots: longest first onto the lightest, or in turn."""
    if strategy == "round_robin":
        return {s: i % slots for i, s in enumerate(sorted(sizes))}
    load, out = [(0, s) for s in range(slots)], {}
    for sub, n in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        rows, s = load[0]
        heapq.heapreplace(load, (rows + n, s))
        out[sub] = s
    return out


def layout_replicated(df: DataFrame, keys: list[str], slots: int) -> dict[str, DataFrame]:
    return {k: layout_hash(df, k, slots) for k in keys}


def pick_replica(replicas: dict[str, DataFrame], group: list[str]) -> str:
    """The copy hashed on a grouping column, else the first."""
    return next((g for g in group if g in replicas), next(iter(replicas)))


def plain_one_phase(df: DataFrame, group: list[str], aggs: list[Column], slots: int) -> DataFrame:
    """All rows shuffled by the group, then aggregated."""
    return df.repartition(slots, *group).groupBy(*group).agg(*aggs)


def plain_two_phase(df: DataFrame, group: list[str], aggs: list[Column]) -> DataFrame:
    """Partial aggregates shuffled, then merged: Spark's own plan."""
    return df.groupBy(*group).agg(*aggs)


def plain_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """Both sides shuffled and merged."""
    return left.hint("merge").join(right, on, how)
