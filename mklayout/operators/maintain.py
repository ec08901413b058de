"""Updates of a layout: inserts, modifications, deletes, refreshed exceptions, zone maps, and the rebuild rule."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import linking, token, tokenise
from ..plans.rewrite import LayoutFrame
from ..session import staged
from .backmap import apply_layout
from .exceptions import exception_values
from .onepass import MARK, State, assign_batch


def zone_map(df: DataFrame, keys: list[str]) -> DataFrame:
    """(slot, least and greatest value of each key)."""
    return df.groupBy("slot").agg(*[f(k).alias(f"{n}_{k}") for k in keys for n, f in (("lo", F.min), ("hi", F.max))])


def prune_slots(zones: DataFrame, key: str, values: DataFrame) -> list[int]:
    """Slots whose range of the key holds one of values(key): all that a search for them must read."""
    hit = zones.join(values.select(F.col(key).alias("_v")).distinct(), F.col("_v").between(F.col(f"lo_{key}"), F.col(f"hi_{key}")), "left_semi")
    return sorted(r.slot for r in hit.select("slot").collect())  # a row for each slot at most


def refresh_exceptions(frame: LayoutFrame, df: DataFrame, delta: DataFrame, zones: DataFrame | None = None) -> LayoutFrame:
    """Flags of df after delta's rows changed: only values in delta can become exceptions; older flags stay.

    With zones (zone_map) the search for such values reads the slots whose ranges hold one of delta's values only.
    """
    whole = df
    for k in frame.keys:
        touched = delta.select(F.col(k).alias("_t")).distinct()
        near = whole if zones is None else whole.where(F.col("slot").isin(prune_slots(zones, k, delta)))
        rows = near.join(touched, F.col(k).eqNullSafe(F.col("_t")), "left_semi")
        new = exception_values(rows, k).select(F.col("value").alias("_v"), F.lit(True).alias("_n"))
        old = whole.where(F.col(f"x_{k}")).select(F.col(k).alias("_w"), F.lit(True).alias("_o")).distinct()
        df = df.join(new, F.col(k).eqNullSafe(F.col("_v")), "left").join(old, F.col(k).eqNullSafe(F.col("_w")), "left")
        df = df.withColumn(f"x_{k}", F.coalesce("_n", "_o", F.lit(False))).drop("_v", "_n", "_w", "_o")
    return LayoutFrame(df, frame.keys, frame.slots)


def state_of(frame: LayoutFrame) -> State:
    """The assigner's state that a layout stands for: clean values with their slot, exceptions marked, the slots' rows."""
    flat = tokenise(frame.df, frame.keys, [F.col("slot"), *[F.col(f"x_{k}").alias(f"x{i}") for i, k in enumerate(frame.keys)]])
    entries = [F.struct(linking(i).alias("token"), F.when(F.col(f"x{i}"), F.lit(MARK)).otherwise(F.col("slot")).alias("slot")) for i in range(len(frame.keys))]
    log = flat.select(F.explode(F.array(*entries)).alias("e")).select(F.lit(0).alias("version"), "e.token", F.col("e.slot").cast("int").alias("slot")).where("token is not null").distinct()
    counts = {r.slot: r["count"] for r in frame.df.groupBy("slot").count().collect()}  # a row for each slot
    return State(staged(log, "state"), [counts.get(s, 0) for s in range(frame.slots)])


def insert_rows(frame: LayoutFrame, delta: DataFrame, state: State | None = None, row_id: str = "row_id") -> LayoutFrame:
    """The layout with delta's rows, placed by the one-pass method from its saved state; the result carries the next state.

    Without a state the layout's own is read off. A value that delta makes exceptional had one slot before: flags are
    looked up again in those slots alone, all others are only read on.
    """
    keys = frame.keys
    state = state or frame.state or state_of(frame)
    placed, after = assign_batch(tokenise(delta, keys, [F.col(row_id).alias("row_id")]), len(keys), frame.slots, state)
    seen = after.log.where(F.col("version") == after.version).select("token", "slot")
    marked = staged(seen.where(F.col("slot") == MARK).select("token"), "marked")
    before = state.of(marked).where(F.col("slot") >= 0)
    touched = sorted(r.slot for r in before.select("slot").distinct().collect())  # a row for each slot at most
    new = apply_layout(delta, placed.drop("case"), row_id)
    for k in keys:
        new = new.withColumn(f"x_{k}", F.lit(False))

    def flagged(rows: DataFrame) -> DataFrame:
        for i, k in enumerate(keys):
            mine = marked.select(F.col("token").alias("_t"), F.lit(True).alias("_m"))
            # NULL is in no state: its rows may lie anywhere, so they are always exceptions
            flag = F.col(f"x_{k}") | F.coalesce("_m", F.lit(False)) | F.col(k).isNull()
            rows = rows.join(mine, token(rows, k, i) == F.col("_t"), "left").withColumn(f"x_{k}", flag).drop("_t", "_m")
        return rows

    null = F.lit(False)
    for k in keys:
        null = null | F.col(k).isNull()
    again = F.col("slot").isin(touched) | null
    whole = frame.df.where(~again).unionByName(flagged(frame.df.where(again).unionByName(new.select(frame.df.columns))))
    return LayoutFrame(whole, keys, frame.slots, state=after)


def delete_rows(frame: LayoutFrame, ids: DataFrame, row_id: str = "row_id", shrink: bool = False) -> LayoutFrame:
    """Rows go; flags may stay where they are no longer needed, which is harmless; shrink computes them anew."""
    left = frame.df.join(ids.select(F.col(row_id).alias("_d")), F.col(row_id) == F.col("_d"), "left_anti")
    if shrink:
        from .exceptions import with_flags

        left = with_flags(left.drop(*[f"x_{k}" for k in frame.keys]), frame.keys)
    return LayoutFrame(left, frame.keys, frame.slots, state=frame.state)


def modify_rows(frame: LayoutFrame, changed: DataFrame, row_id: str = "row_id") -> LayoutFrame:
    """changed holds whole new rows: the old ones go, the new ones are inserted."""
    return insert_rows(delete_rows(frame, changed, row_id), changed)


def should_rebuild(history: list[float], max_exc: float = 30.0, growth: float = 1.5) -> bool:
    """Whether the last exception rate is above max_exc, or growth times the first."""
    return bool(history) and (history[-1] > max_exc or history[-1] > growth * max(history[0], 1.0))
