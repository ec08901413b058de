"""Exception sets: values that span slots or own a conflict row, their index in several stored forms, scans and statistics."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import token, tokenise, tokens
from ..session import staged


def multi_slot_values(df: DataFrame, key: str) -> DataFrame:
    return df.groupBy(F.col(key).alias("value")).agg(F.min("slot").alias("lo"), F.max("slot").alias("hi")).where("lo <> hi").select("value")


def conflict_values(df: DataFrame, key: str) -> DataFrame:
    if "conflict" not in df.columns:
        return df.select(F.col(key).alias("value")).limit(0)
    return df.where("conflict").select(F.col(key).alias("value")).distinct()


def exception_values(df: DataFrame, key: str) -> DataFrame:
    return multi_slot_values(df, key).union(conflict_values(df, key)).distinct()


def exception_rows(df: DataFrame, key: str) -> DataFrame:
    """The rows of a key's exception set."""
    values = exception_values(df, key)
    return df.join(values, F.col(key).eqNullSafe(F.col("value")), "left_semi")


def exception_tokens(df: DataFrame, keys: list[str]) -> DataFrame:
    """Tokens of all keys' exception values, by one aggregate over one pass of the rows."""
    marked = F.col("conflict") if "conflict" in df.columns else F.lit(False)
    flat = tokenise(df, keys, [F.col("slot"), marked.alias("odd")])
    each = flat.select("slot", "odd", F.explode(F.array(*tokens(keys))).alias("token"))
    found = each.groupBy("token").agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"), F.max("odd").alias("odd"))
    return found.where("lo <> hi or odd").select("token")


def with_flags(df: DataFrame, keys: list[str]) -> DataFrame:
    """df with a boolean x_<key> for each key: whether the row's value is exceptional."""
    values = staged(exception_tokens(df, keys), "exceptions")
    for i, k in enumerate(keys):
        mine = values.where(F.col("token").startswith(f"{i}:")).select(F.col("token").alias("_t"), F.lit(True).alias("_x"))
        df = df.join(mine, token(df, k, i) == F.col("_t"), "left").withColumn(f"x_{k}", F.coalesce("_x", F.lit(False))).drop("_t", "_x")
    return df


def composite_flag(columns: list[str]):
    """A row is exceptional for several layout keys together only if it is for each of them."""
    flag = F.col(columns[0])
    for c in columns[1:]:
        flag = flag & F.col(c)
    return flag


@dataclass
class ExceptionIndex:
    """One exception set for each key, or one shared; shards by slot where rows are named."""

    keys: list[str]
    form: str
    shards: dict[str, DataFrame] = field(default_factory=dict)


def build_exception_index(df: DataFrame, keys: list[str], form: str = "flag", row_id: str = "row_id") -> ExceptionIndex:
    """form: flag (columns x_<key>), values, rowid (slot, row_id), bitmap (slot, bucket, bits), shared (one set of rows)."""
    index = ExceptionIndex(keys, form)
    if form == "flag":
        index.shards["*"] = with_flags(df, keys)
        return index
    for k in keys:
        rows = exception_rows(df, k)
        if form == "values":
            index.shards[k] = exception_values(df, k)
        elif form == "bitmap":
            bit = lambda c: F.bitmap_bit_position(c)
            index.shards[k] = rows.groupBy("slot", F.bitmap_bucket_number(row_id).alias("bucket")).agg(F.bitmap_construct_agg(bit(row_id)).alias("bits"))
        else:
            index.shards[k] = rows.select("slot", F.col(row_id).alias("row_id"))
    if form == "shared":
        shared = index.shards[keys[0]]
        for k in keys[1:]:
            shared = shared.union(index.shards[k])
        index.shards = {"*": shared.distinct()}
    return index


def scan(layout: DataFrame, key: str, mode: str = "all") -> DataFrame:
    """exclude or only the key's exceptions, from flags that the file scan can filter by."""
    if mode == "all":
        return layout
    return layout.where(F.col(f"x_{key}") if mode == "only" else ~F.col(f"x_{key}"))


def index_stats(layout: DataFrame, keys: list[str]) -> DataFrame:
    """(slot, rows, exceptions of each key)."""
    return layout.groupBy("slot").agg(F.count("*").alias("rows"), *[F.count_if(F.col(f"x_{k}")).alias(f"x_{k}") for k in keys])
