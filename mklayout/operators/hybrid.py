"""Methods that combine others: components first, key dropping, the graph route end to end, and layouts from given slots."""

from __future__ import annotations

from functools import partial
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import assigned_quality, at_once
from ..session import staged
from .backmap import backmap_edge_cut, backmap_row_edge, backmap_row_vertex
from .components import component_sizes, pack_components, row_components
from .cuts import PARTITIONERS, label_propagation_edge_cut
from .exceptions import with_flags
from .graphs import row_edge_graph, row_vertex_graph
from .onepass import assign_combinations, assign_sequential, expanded
from .onepass import combinations as distinct_combinations


def layout_from_slots(df: DataFrame, keys: list[str], slot: str = "slot") -> DataFrame:
    """A layout from any slot column: the same rows with exception flags."""
    return with_flags(df if slot == "slot" else df.withColumnRenamed(slot, "slot"), keys)


def trivial_layout(df: DataFrame, keys: list[str], slots: int, row_id: str = "row_id") -> DataFrame:
    """Every row an exception for every key: the upper bound."""
    out = df.withColumn("slot", F.pmod(F.xxhash64(row_id), F.lit(slots)).cast("int"))
    for k in keys:
        out = out.withColumn(f"x_{k}", F.lit(True))
    return out


def layout_graph(df: DataFrame, keys: list[str], slots: int, cut: str = "expansion", graph: str = "row_edge", seed: int = 0, row_id: str = "row_id") -> DataFrame:
    """Graph, partitioner, back-map: (row_id, slot, conflict, raw_part)."""
    if graph == "row_vertex":
        edges = row_vertex_graph(df, keys, row_id, "path").select("src", "dst").distinct()
        return backmap_row_vertex(PARTITIONERS[cut](edges, slots, seed), df, slots, row_id)
    edges = row_edge_graph(df, keys, row_id, "weighted").groupBy("src", "dst").agg(F.sum("weight").alias("weight"))
    if cut == "label":
        return backmap_edge_cut(label_propagation_edge_cut(edges, slots, seed=seed), df, keys, slots, row_id)
    return backmap_row_edge(PARTITIONERS[cut](edges, slots, seed), df, keys, slots, row_id)


def assign_hybrid(df: DataFrame, keys: list[str], slots: int, epsilon: float = 0.05, inner: str = "onepass", row_id: str = "row_id", order: list[str] | None = None) -> DataFrame:
    """(row_id, slot): components of at most a fair share stay whole and are packed; larger ones go through expansion or one-pass."""
    comp = staged(row_components(df, keys, row_id), "components")
    sizes = staged(component_sizes(comp), "sizes")
    n = comp.count()
    limit = max(1.0, (1 + epsilon) * n / slots)
    small, big = sizes.where(F.col("rows") <= limit), sizes.where(F.col("rows") > limit)
    whole = comp.join(pack_components(small, slots), "component").select("row_id", "slot")
    if big.isEmpty():
        return whole
    rows = staged(df.join(comp.join(F.broadcast(big.select("component")), "component", "left_semi").select(F.col("row_id").alias("_r")), F.col(row_id) == F.col("_r"), "left_semi"), "oversize")
    cut = layout_graph(rows, keys, slots, "expansion", row_id=row_id) if inner == "expansion" else assign_sequential(rows, keys, slots, order or [], row_id, unit="combination")
    return whole.union(cut.select("row_id", "slot"))


def assign_with_key_dropping(df: DataFrame, keys: list[str], slots: int, max_exc: float = 20.0, alpha_max: float = 3.0, row_id: str = "row_id", order: list[str] | None = None) -> tuple[DataFrame, list[str]]:
    """(slot map, dropped keys): the largest subset of keys whose combination layout is good; the others are all exceptions."""
    def tried(subset):
        assigned = assign_combinations(distinct_combinations(df, list(subset), order or [], row_id), len(subset), slots)
        q = assigned_quality(assigned, len(subset), slots)
        return max(x or 0.0 for x in q["exc"]), q["alpha_nonempty"] or 1.0, subset, assigned

    for size in range(len(keys), 0, -1):
        results = at_once([partial(tried, subset) for subset in combinations(keys, size)])
        found = [x for x in results if x[0] <= max_exc and x[1] <= alpha_max]
        if found:
            _, _, subset, assigned = min(found, key=lambda x: x[:3])
            return staged(expanded(df, list(subset), assigned, row_id), "slots"), [k for k in keys if k not in subset]
    raise ValueError("no key gives a good layout")
