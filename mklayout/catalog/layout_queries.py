"""Quality of every construction method on the two roles: exception rates and balance."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import components, hybrid, onepass
from ..operators.backmap import apply_layout
from ..operators.exceptions import with_flags
from .inputs import ARRIVAL, ROLES, roles
from .registry import add

PARTS = 4

METHODS = {
    "onepass": lambda r: onepass.assign_sequential(r, ROLES, PARTS, ARRIVAL),
    "combination": lambda r: onepass.assign_sequential(r, ROLES, PARTS, ARRIVAL, unit="combination"),
    "locked": lambda r: onepass.assign_locked(r, ROLES, PARTS, ARRIVAL)[0],
    "optimistic": lambda r: onepass.assign_optimistic(r, ROLES, PARTS, batches=2, retries=2),
    "hybrid": lambda r: hybrid.assign_hybrid(r, ROLES, PARTS),
    "hybrid_expansion": lambda r: hybrid.assign_hybrid(r, ROLES, PARTS, inner="expansion"),
    "expansion": lambda r: hybrid.layout_graph(r, ROLES, PARTS),
    "random_cut": lambda r: hybrid.layout_graph(r, ROLES, PARTS, "random"),
    "degree_cut": lambda r: hybrid.layout_graph(r, ROLES, PARTS, "degree"),
    "labelprop": lambda r: hybrid.layout_graph(r, ROLES, PARTS, "label"),
    "components": lambda r: components.layout_components(r, ROLES, PARTS),
    "keydrop": lambda r: hybrid.assign_with_key_dropping(r, [*ROLES, "l_suppkey"], PARTS)[0],
}


#: How a row without a known value finds its slot, and which of its values decides where they disagree.
VARIANTS = {
    "to_hash": {"choose": "hash"},
    "to_turn": {"choose": "round_robin"},
    "to_random": {"choose": "random"},
    "by_first": {"decide": "first"},
    "by_rarest": {"decide": "rarest"},
    "by_largest": {"decide": "largest"},
}


def _variant(options):
    return lambda r: onepass.assign_sequential(r, ROLES, PARTS, ARRIVAL, unit="combination", **options)


METHODS |= {f"onepass_{name}": _variant(options) for name, options in VARIANTS.items()}


def quality(rows, slotmap, keys, parts):
    """One row: exception rates in percent, rows, and the balance measures."""
    laid = with_flags(apply_layout(rows, slotmap), keys)
    rates = laid.agg(*[F.round(100 * F.avg(F.col(f"x_{k}").cast("int")), 3).alias(f"e_{k}") for k in keys], F.count("*").alias("rows"))
    return rates.crossJoin(measures.imbalance(laid, parts))  # two single rows


def _quality(method):
    def run(spark, sf_dir):
        rows = roles(spark, sf_dir)
        got = quality(rows, METHODS[method](rows), ROLES, PARTS)
        return got.withColumnsRenamed({"e_bill_cust": "e_bill", "e_ship_cust": "e_ship"})

    return run


for _method in METHODS:
    add(f"layout__{_method}_quality", _quality(_method))


def _held(method):
    def run(spark, sf_dir):
        """All rows once, in one of the slots, clean values in one slot."""
        rows = roles(spark, sf_dir)
        laid = with_flags(apply_layout(rows, METHODS[method](rows).drop("conflict", "raw_part", "case")), ROLES)
        whole = laid.agg(F.count("*").alias("rows"), F.count_distinct("row_id").alias("ids"), F.count_if((F.col("slot") < 0) | (F.col("slot") >= PARTS)).alias("outside"))
        return whole.crossJoin(measures.check_relaxed_locality(laid, ROLES).agg(F.sum("violating_values").alias("faults")))  # two single rows

    return run


for _method in ("onepass", "combination", "locked", "optimistic", "hybrid", "expansion", "labelprop", "random_cut", "degree_cut", "hybrid_expansion", "components", "keydrop", *(f"onepass_{name}" for name in VARIANTS)):
    add(f"layout__{_method}_holds", _held(_method), "SELECT count(*) AS rows, count(*) AS ids, CAST(0 AS BIGINT) AS outside, CAST(0 AS BIGINT) AS faults FROM lineitem")
