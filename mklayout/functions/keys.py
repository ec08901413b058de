"""Canonical tokens of key values: one string for each value, distinct between keys. NULL has a token, but links no rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def token(df: DataFrame, name: str, index: int) -> Column:
    kind, c = df.schema[name].dataType, F.col(f"`{name}`")
    if isinstance(kind, T.MapType):
        raise ValueError(f"{name}: a map can't be a key")
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        c = F.when(F.isnan(c), F.lit("NaN")).otherwise((c + F.lit(0.0)).cast("string"))
    elif isinstance(kind, (T.StructType, T.ArrayType)):
        c = F.to_json(c)
    elif isinstance(kind, T.BinaryType):
        c = F.hex(c)
    return F.concat(F.lit(f"{index}:"), F.coalesce(F.concat(F.lit("="), c.cast("string")), F.lit("null")))


def null_token(index: int) -> str:
    """NULL of a key. It equals nothing in joins, so no two rows belong together because of it."""
    return f"{index}:null"


def linking(index: int) -> Column:
    """The token column t<index>, NULL where the key is."""
    return F.when(F.col(f"t{index}") != null_token(index), F.col(f"t{index}"))


def tokenise(df: DataFrame, keys: list[str], keep: list[str] | None = None) -> DataFrame:
    """Columns keep, then t0, t1, .. for the keys: all that layout methods read."""
    return df.select(*(keep or []), *[token(df, k, i).alias(f"t{i}") for i, k in enumerate(keys)])


def tokens(keys: list[str]) -> list[str]:
    return [f"t{i}" for i in range(len(keys))]
