"""Two graph encodings of a table: rows as vertices, or key values as vertices; vertex numbering and size guards."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import linking, null_token, tokenise, tokens
from ..session import with_row_id

CHAIN = 4096  # buckets into which a value's rows are salted before they are chained


def row_vertex_bound(df: DataFrame, keys: list[str]) -> int:
    """Edges of the multigraph on rows: each value with f rows gives f (f - 1) / 2."""
    flat = tokenise(df, keys).select(F.explode(F.array(*_links(keys))).alias("t")).where("t is not null").groupBy("t").agg(F.count("*").alias("f"))
    return int(flat.agg(F.coalesce(F.sum(F.col("f") * (F.col("f") - 1) / 2), F.lit(0))).first()[0])


def _links(keys: list[str]) -> list:
    """The token columns; NULL links no rows."""
    return [linking(i) for i in range(len(keys))]


def row_vertex_cliques(df: DataFrame, keys: list[str], row_id: str = "row_id", form: str = "multi") -> DataFrame:
    """(key_idx, t, row_id, l0, l1, ..): the graph on rows as the cliques that it consists of, a row for each vertex and linking value.

    Linear in the rows, where edges are quadratic in a value's. With form distinct the vertices are key combinations,
    each under its least row id. l0, l1, .. are all of the vertex's linking tokens.
    """
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id")])
    if form == "distinct":
        flat = flat.groupBy(*tokens(keys)).agg(F.min("row_id").alias("row_id"))
    flat = flat.select("row_id", *[t.alias(f"l{i}") for i, t in enumerate(_links(keys))])
    names = [f"l{i}" for i in range(len(keys))]
    return flat.select("row_id", *names, F.posexplode(F.array(*names)).alias("key_idx", "t")).where("t is not null").select("key_idx", "t", "row_id", *names)


def edge_count(cliques: DataFrame) -> DataFrame:
    """(edges): the edges of the multigraph that cliques stand for, f (f - 1) / 2 for each value of f vertices."""
    sizes = cliques.groupBy("t").agg(F.count("*").alias("f"))
    return sizes.agg(F.coalesce(F.sum(F.expr("f * (f - 1) div 2")), F.lit(0)).alias("edges"))


def row_vertex_graph(df: DataFrame, keys: list[str], row_id: str = "row_id", form: str = "multi", limit: int | None = None) -> DataFrame:
    """Edges (src, dst, key_idx or weight) between rows that agree on a key.

    form: multi (an edge for each key), weighted (agreeing keys as weight), distinct (vertices are key combinations),
    path (rows of a value chained instead of all pairs: the same components, at most a row an edge). The first three
    are quadratic in a value's rows; with a limit they are counted beforehand and refused above it. Edges come straight
    from the join of a value's rows: none is shuffled, also not for weights, as a pair is made at its first agreeing key
    alone. row_vertex_cliques is the same graph in linear space.
    """
    if form == "path":
        flat = tokenise(df, keys, [F.col(row_id).alias("row_id")])
        rows = flat.select("row_id", F.posexplode(F.array(*_links(keys))).alias("key_idx", "t")).where("t is not null").withColumn("salt", F.pmod(F.xxhash64("row_id"), F.lit(CHAIN)))
        chained = rows.select(F.lag("row_id").over(Window.partitionBy("t", "salt").orderBy("row_id")).alias("src"), F.col("row_id").alias("dst"), "key_idx", "t", "salt")
        inside = chained.where("src is not null").select("src", "dst", "key_idx")
        heads = rows.groupBy("t", "salt", "key_idx").agg(F.min("row_id").alias("head"))  # at most CHAIN a value
        across = heads.select(F.lag("head").over(Window.partitionBy("t").orderBy("head")).alias("src"), F.col("head").alias("dst"), "key_idx").where("src is not null")
        return inside.union(across)
    rows = row_vertex_cliques(df, keys, row_id, form)
    if limit is not None and (n := edge_count(rows).first()[0]) > limit:
        raise MemoryError(f"{n} edges between rows; use the graph on values or the path form")
    agree = [F.coalesce(F.col(f"l{i}") == F.col(f"m{i}"), F.lit(False)) for i in range(len(keys))]
    other = rows.select(F.col("row_id").alias("dst"), F.col("t").alias("u"), *[F.col(f"l{i}").alias(f"m{i}") for i in range(len(keys))])
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # few bytes come in, many edges go out: partitions must not be merged
    met = rows.repartition(parts, "t").join(other.repartition(parts, "u"), (F.col("t") == F.col("u")) & (F.col("row_id") < F.col("dst")))
    if form != "weighted":
        return met.select(F.col("row_id").alias("src"), "dst", "key_idx")
    for i, same in enumerate(agree):
        met = met.where((F.col("key_idx") <= i) | ~same)
    return met.select(F.col("row_id").alias("src"), "dst", sum((same.cast("long") for same in agree), F.lit(0).cast("long")).alias("weight"))


def vertex_dictionary(df: DataFrame, keys: list[str], how: str = "hash") -> DataFrame:
    """(key_idx, token, vid): hash (64 bits, collisions refused), dense (0, 1, ..), or offset (integer keys shifted past each other's extremes)."""
    if how == "offset":
        ends = df.agg(*[f(F.col(k).cast("long")).alias(f"{n}{i}") for i, k in enumerate(keys) for n, f in (("lo", F.min), ("hi", F.max))]).first()
        at, parts = 0, []
        for i, k in enumerate(keys):
            lo, hi = ends[f"lo{i}"], ends[f"hi{i}"]
            parts.append(tokenise(df, keys, [F.col(k).cast("long").alias("v")]).select(F.lit(i).alias("key_idx"), F.col(f"t{i}").alias("token"), (F.col("v") - lo + at).alias("vid")).where("v is not null").distinct())
            at += (hi or 0) - (lo or 0) + 1
        out = parts[0]
        for p in parts[1:]:
            out = out.union(p)
        return out
    values = tokenise(df, keys).select(F.posexplode(F.array(*tokens(keys))).alias("key_idx", "token")).distinct()
    if how == "dense":
        return with_row_id(values, ["key_idx", "token"], "vid")
    out = values.withColumn("vid", F.xxhash64("token"))
    if not out.groupBy("vid").count().where("count > 1").isEmpty():
        raise ValueError("two values have one hash; use dense numbers")
    return out


def row_edge_graph(df: DataFrame, keys: list[str], row_id: str = "row_id", form: str = "multi") -> DataFrame:
    """Edges between key values, one for each row and pair of keys: (row_id, pair, src, dst), or weighted (pair, src, dst, weight).

    Vertices are 64-bit hashes of tokens, so no dictionary is joined.
    """
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id")])
    pairs = [F.struct(F.lit(f"{i}-{j}").alias("pair"), F.xxhash64(f"t{i}").alias("src"), F.xxhash64(f"t{j}").alias("dst")) for i, j in combinations(range(len(keys)), 2)]
    nulls = [F.xxhash64(F.lit(null_token(i))) for i in range(len(keys))]
    edges = flat.select("row_id", F.explode(F.array(*pairs)).alias("e")).select("row_id", "e.pair", "e.src", "e.dst").where(~F.col("src").isin(*nulls) & ~F.col("dst").isin(*nulls))
    return edges if form == "multi" else edges.groupBy("pair", "src", "dst").agg(F.count("*").alias("weight"))
