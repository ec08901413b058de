"""Search for key combinations: enumeration, correlated pairs, level-wise growth, acceptance, advice."""

from __future__ import annotations

from functools import partial
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import assigned_quality, at_once, cramers_v, key_profile
from ..operators.onepass import assign_combinations
from ..operators.onepass import combinations as distinct_combinations


def enumerate_keys(columns: list[str], sizes=(2, 3)) -> list[tuple[str, ...]]:
    return [c for n in sizes for c in combinations(columns, n)]


def correlated_pairs(df: DataFrame, columns: list[str], least: float = 0.9) -> DataFrame:
    out = None
    for a, b in combinations(columns, 2):
        one = cramers_v(df, a, b)
        out = one if out is None else out.union(one)
    return out.where(F.col("v") > least)


def quality(df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id", order: list[str] | None = None) -> dict:
    """alpha and exception rates of the combination layout on these keys."""
    q = assigned_quality(assign_combinations(distinct_combinations(df, keys, order or [], row_id), len(keys), slots), len(keys), slots)
    return q | {"exc": dict(zip(keys, q["exc"], strict=True))}


def is_good(q: dict, max_alpha: float = 1.1, max_exc: float = 20.0) -> bool:
    return q["alpha"] is not None and q["alpha"] <= max_alpha and max(q["exc"].values()) <= max_exc


def search_keys(df: DataFrame, columns: list[str], slots: int, min_v: float = 0.9, max_exc: float = 20.0, max_alpha: float = 1.1, max_k: int = 4, row_id: str = "row_id") -> dict[tuple[str, ...], dict]:
    """Good key sets by growth: correlated pairs first, then sets all of whose subsets one key smaller were good."""
    good: dict[tuple[str, ...], dict] = {}
    level = [(r.a, r.b) for r in correlated_pairs(df, columns, min_v).collect()]  # at most a row for each pair of columns
    narrow = df.select(row_id, *columns)
    for size in range(2, max_k + 1):
        measured = zip(level, at_once([partial(quality, narrow, list(keys), slots, row_id) for keys in level]), strict=True)
        here = {keys: q for keys, q in measured if is_good(q, max_alpha, max_exc)}
        good |= here
        level = [c for c in combinations(columns, size + 1) if all(s in here for s in combinations(c, size))]
        if not level:
            break
    return good


def advise(df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id", least_values: int = 100) -> str:
    """use, avoid: few values, avoid: imbalance, or avoid: exceptions."""
    few = [r.key for r in key_profile(df, keys).collect() if r["values"] < least_values * max(1, slots // 4)]
    if few:
        return "avoid: few values in " + ", ".join(sorted(few))
    q = quality(df, keys, slots, row_id)
    if q["alpha_nonempty"] > 2 or q["empty"]:
        return "avoid: imbalance"
    return "use" if max(q["exc"].values()) <= 20 else "avoid: exceptions"
