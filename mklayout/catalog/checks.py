"""Locality, closure and completeness of layouts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures
from ..operators import baselines, hybrid
from .inputs import BILL_SHIP, ROLES, SLOTS, hybrid_layout, modulo, modulo_layout, onepass_layout, orders_layout, roles
from .registry import add, query

COMBINED = {
    "sum": "(bill_cust % 16 + ship_cust % 16) % 8",
    "xor": "xor(bill_cust % 16, ship_cust % 16) % 8",
    "multiply": "((bill_cust % 16 + 1) * (ship_cust % 16 + 1)) % 8",
    "shift": "((bill_cust % 16) * 32 + ship_cust % 16) % 8",
}


def locality_sql(slot: str) -> str:
    spans = " UNION ALL ".join(
        f"SELECT '{k}' AS key, count(*) FILTER (lo <> hi) AS violating_values, CAST(coalesce(sum(n) FILTER (lo <> hi), 0) AS BIGINT) AS violating_rows"
        f" FROM (SELECT min(slot) lo, max(slot) hi, count(*) n FROM l GROUP BY {k})"
        for k in ROLES
    )
    return BILL_SHIP + f", l AS (SELECT *, {slot} AS slot FROM bs) {spans}"


def nothing_sql(keys: list[str], *columns: str) -> str:
    """What a layout without faults gives: a zero for each key."""
    return f"SELECT unnest({keys!r}) AS key, " + ", ".join(f"CAST(0 AS BIGINT) AS {c}" for c in columns)


@query("check__mk_hash_bill", locality_sql("bill_cust % 8"))
def hash_on_bill(spark, sf_dir):
    return measures.check_locality(baselines.layout_modulo(roles(spark, sf_dir), "bill_cust", SLOTS), ROLES)


@query("check__mk_hash_ship", locality_sql("ship_cust % 8"))
def hash_on_ship(spark, sf_dir):
    return measures.check_locality(baselines.layout_modulo(roles(spark, sf_dir), "ship_cust", SLOTS), ROLES)


def _combined(op: str):
    def run(spark, sf_dir):
        return measures.check_locality(baselines.layout_combined_hash(roles(spark, sf_dir), ROLES, 16, SLOTS, op, modulo), ROLES)

    return run


for _op, _slot in COMBINED.items():
    add(f"check__mk_combined_{_op}", _combined(_op), locality_sql(_slot))


def _surrogate(combine: str):
    def run(spark, sf_dir):
        return measures.check_locality(baselines.layout_surrogate(roles(spark, sf_dir), ROLES, SLOTS, combine), ROLES)

    return run


add("check__mk_surrogate_constant", _surrogate("constant"), locality_sql("0"))


@query("check__mk_surrogate_pairs_local", BILL_SHIP + "SELECT how, count(*) AS pairs, CAST(0 AS BIGINT) AS spread FROM (SELECT DISTINCT bill_cust, ship_cust FROM bs), (SELECT unnest(['concat', 'interleave', 'sum']) AS how) GROUP BY how")
def surrogate_pairs(spark, sf_dir):
    """A surrogate keeps each pair of values in one slot, which is all that it can promise."""
    out = None
    for how in ("concat", "interleave", "sum"):
        laid = baselines.layout_surrogate(roles(spark, sf_dir), ROLES, SLOTS, how)
        pairs = laid.groupBy(*ROLES).agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"))
        one = pairs.agg(F.count("*").alias("pairs"), F.count_if(F.col("lo") != F.col("hi")).alias("spread")).select(F.lit(how).alias("how"), "pairs", "spread")
        out = one if out is None else out.union(one)
    return out


@query("check__mk_hier", locality_sql("(bill_cust % 4) * 4 + ship_cust % 4"))
def hierarchical(spark, sf_dir):
    return measures.check_locality(baselines.layout_hierarchical(roles(spark, sf_dir), ROLES, [4, 4], modulo), ROLES)


_GROUPS = [["bill_cust", "l_partkey"], ["ship_cust"], ["l_partkey"]]


@query("check__derived", BILL_SHIP + ", l AS (SELECT *, bill_cust % 8 AS slot FROM bs) " + " UNION ALL ".join(f"SELECT '{','.join(g)}' AS columns, {str('bill_cust' in g).lower()} AS local, count(*) FILTER (lo <> hi) AS split FROM (SELECT min(slot) lo, max(slot) hi FROM l GROUP BY {', '.join(g)})" for g in _GROUPS))
def derived_locality(spark, sf_dir):
    """What the rule derives for groups on a layout by bill_cust, and how many groups its rows split."""
    laid, out = baselines.layout_modulo(roles(spark, sf_dir), "bill_cust", SLOTS), None
    for g in _GROUPS:
        spans = laid.groupBy(*g).agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"))
        one = spans.agg(F.count_if(F.col("lo") != F.col("hi")).alias("split")).select(F.lit(",".join(g)).alias("columns"), F.lit(measures.local_keys(["bill_cust"], g)).alias("local"), "split")
        out = one if out is None else out.union(one)
    return out


@query("check__relaxed", nothing_sql(ROLES, "violating_values", "violating_rows"))
def relaxed(spark, sf_dir):
    return measures.check_relaxed_locality(onepass_layout(spark, sf_dir).df, ROLES)


@query("check__value_closed", nothing_sql(ROLES, "split_values"))
def value_closed(spark, sf_dir):
    return measures.check_value_closed(onepass_layout(spark, sf_dir).df, ROLES)


@query("check__partition", "SELECT CAST(0 AS BIGINT) AS lost, CAST(0 AS BIGINT) AS doubled")
def complete(spark, sf_dir):
    return measures.check_partition(roles(spark, sf_dir), hybrid_layout(spark, sf_dir).df)


@query("check__natural_components_local", nothing_sql(["l_orderkey", "o_custkey"], "violating_values", "violating_rows"))
def natural_components(spark, sf_dir):
    return measures.check_locality(orders_layout(spark, sf_dir).df, ["l_orderkey", "o_custkey"])


@query("check__given_slots", locality_sql("l_suppkey % 8"))
def given_slots(spark, sf_dir):
    """Any column of slots makes a layout: its flags are those values that span slots."""
    laid = hybrid.layout_from_slots(roles(spark, sf_dir).withColumn("at", F.pmod("l_suppkey", F.lit(SLOTS)).cast("int")), ROLES, "at")
    rows = laid.agg(*[F.count_if(F.col(f"x_{k}")).alias(k) for k in ROLES], *[F.count_distinct(F.when(F.col(f"x_{k}"), F.col(k))).alias(f"v_{k}") for k in ROLES])
    return rows.select(F.explode(F.array(*[F.struct(F.lit(k).alias("key"), F.col(f"v_{k}").alias("violating_values"), F.col(k).alias("violating_rows")) for k in ROLES])).alias("r")).select("r.*")


@query("check__trivial_layout", BILL_SHIP + "SELECT count(*) AS rows, count(*) AS exceptions FROM bs")
def trivial(spark, sf_dir):
    laid = hybrid.trivial_layout(roles(spark, sf_dir), ROLES, SLOTS)
    return laid.agg(F.count("*").alias("rows"), F.count_if(F.col("x_bill_cust") & F.col("x_ship_cust")).alias("exceptions"))


@query("check__modulo_flags_are_closed", nothing_sql(ROLES, "split_values"))
def modulo_closed(spark, sf_dir):
    return measures.check_value_closed(modulo_layout(spark, sf_dir).df, ROLES)
