"""SimHash fingerprints and near-duplicate components found by multi-index hashing."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from .common import LOWER, batch, staged, utf8
from .components import components

BITS = 64
#: Stored fingerprints compared at once with the probes of one bucket.
BLOCK = 2048
#: Rows of a bucket above which it is dealt in parts, part against part.
PART = 16384


def simhash(text: str | None, shingle: int = 3, seed: int = 42) -> int:
    """Signed 64-bit fingerprint: bit j is set if it is set in over half of the shingles' hashes; no words: 0."""
    words = utf8(text).translate(LOWER).split()
    if not words:
        return 0
    if len(words) <= shingle:
        grams = [b" ".join(words)]
    else:
        grams = map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))
    digest = xxhash.xxh64_digest
    raw = b"".join([digest(g, seed) for g in grams])
    hashes = np.frombuffer(raw, np.uint8).reshape(-1, 8)
    ones = np.zeros(BITS, np.int64)
    for lo in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[lo : lo + (1 << 16)], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes)).tobytes(), "big", signed=True)


def fingerprints(df: DataFrame, text: str = "text", out: str = "fingerprint", shingle: int = 3, seed: int = 42) -> DataFrame:
    """df with one more column: the fingerprint (long) of every whole text. Null or wordless texts get 0."""
    @F.pandas_udf(LongType())
    def udf(column: pd.Series) -> pd.Series:
        return pd.Series([simhash(t, shingle, seed) for t in column], dtype="int64")

    return df.withColumn(out, udf(F.col(text)))


def _near(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Whether rows of words of a and b differ by radius bits or less."""
    return np.bitwise_count(a ^ b).sum(-1, dtype=np.int64) <= radius


def _forest(prints: np.ndarray, nodes: np.ndarray, held: int, radius: int) -> list[tuple[int, int]]:
    """Links of one bucket, whose first held rows are stored: they join what all its matches join, at most one a row; by blocks, never all pairs."""
    names, row = np.unique(nodes, return_inverse=True)
    parent = np.arange(len(names))
    out: list[tuple[int, int]] = []

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for lo in range(0, held, BLOCK):
        stored = prints[lo : min(lo + BLOCK, held)]
        for at in range(lo, len(prints), 128):
            near = _near(stored[:, None], prints[None, at : at + 128], radius)
            for k in np.flatnonzero(near.any(0)):
                b = int(row[at + k])
                for r in np.unique(parent[row[lo + np.flatnonzero(near[:, k])]]):  # one link for each tree touched
                    x, y = find(int(r)), find(b)
                    if x != y:
                        parent[max(x, y)] = min(x, y)
                        out.append((int(names[x]), int(names[y])))
    return out


def _small(prints: np.ndarray, nodes: np.ndarray, first: np.ndarray, size: np.ndarray, held: np.ndarray, radius: int):
    """Matches (stored row, later row) of many small buckets at once."""
    n = held * size
    for lo in range(0, len(n), 1 << 14):
        f, s, m = first[lo : lo + (1 << 14)], size[lo : lo + (1 << 14)], n[lo : lo + (1 << 14)]
        k = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
        i = np.repeat(f, m) + k // np.repeat(s, m)
        j = np.repeat(f, m) + k % np.repeat(s, m)
        keep = (i < j) & (nodes[i] != nodes[j])
        i, j = i[keep], j[keep]
        ok = _near(prints[i], prints[j], radius)
        yield nodes[i[ok]], nodes[j[ok]]


def dealt_buckets(rows: DataFrame, part: int = PART) -> DataFrame:
    """rows with a column sub: buckets of over part rows are cut by a hash of their nodes, and each two cuts meet under one sub; those without a stored row, which link nothing, go."""
    sizes = rows.groupBy("tab", "key").agg(F.count("*").alias("m"), F.max("held").alias("any")).where(F.col("m") > part)
    large = sizes.select("tab", "key", F.when(F.col("any"), F.ceil(F.col("m") / part)).otherwise(0).cast("int").alias("parts"))  # at most one for each part rows
    mine = F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")
    mates = F.when(F.col("parts") > 0, F.sequence(F.lit(0), F.greatest(F.col("parts") - 1, F.lit(0)))).when(F.col("parts") == 0, F.array().cast("array<int>"))
    pairs = F.transform(mates, lambda q: F.least(q, mine) * F.col("parts") + F.greatest(q, mine))
    return rows.join(F.broadcast(large), ["tab", "key"], "left").withColumn("sub", F.explode(F.coalesce(pairs, F.array(F.lit(0))))).drop("parts")


def bucket_links(rows: DataFrame, words: int, radius: int, part: int = PART) -> DataFrame:
    """rows(tab, key, held, node, f0, f1, ..) -> links (src, dst) of nodes whose fingerprints meet in a bucket and are near.

    Buckets are sorted runs of a hash partition, so none is ever a group in memory twice; only buckets with something
    stored and something else are looked at. Large ones are spread over tasks by pairs of their parts.
    """
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    names = [f"f{i}" for i in range(words)]
    dealt = dealt_buckets(rows, part).select("tab", "key", "sub", "held", "node", *names).repartition(n, "tab", "key", "sub").sortWithinPartitions("tab", "key", "sub", F.desc("held"))
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def match(batches):
        kept = None
        for b in batches:
            now = [b.column(i).to_numpy(zero_copy_only=False) for i in range(5 + words)]
            if kept is not None:
                now = [np.concatenate(x) for x in zip(kept, now, strict=True)]
            start = int(np.argmax((now[0] == now[0][-1]) & (now[1] == now[1][-1]) & (now[2] == now[2][-1])))  # the last bucket may go on in the next batch
            kept = [x[start:].copy() for x in now]
            yield from done([x[:start] for x in now])
        if kept is not None:
            yield from done(kept)

    def done(now):
        tab, key, sub, held, node = now[:5]
        if len(tab) < 2:
            return
        prints = np.stack(now[5:], 1).view(np.uint64)
        first = np.flatnonzero(np.r_[True, (tab[1:] != tab[:-1]) | (key[1:] != key[:-1]) | (sub[1:] != sub[:-1])])
        size = np.diff(np.r_[first, len(tab)])
        stored = np.add.reduceat(held.astype(np.int64), first)
        use = (size > 1) & (stored > 0)
        first, size, stored = first[use], size[use], stored[use]
        small = size * stored <= 4096
        for src, dst in _small(prints, node, first[small], size[small], stored[small], radius):
            if len(src):
                yield batch({"src": pa.array(src), "dst": pa.array(dst)}, schema)
        for f, s, h in zip(first[~small], size[~small], stored[~small], strict=True):
            if pairs := _forest(prints[f : f + s], node[f : f + s], int(h), radius):
                src, dst = zip(*pairs, strict=True)
                yield batch({"src": src, "dst": dst}, schema)

    return dealt.mapInArrow(match, "src long, dst long")


def _buckets(prints: DataFrame, words: int, width: int) -> DataFrame:
    """Table rows and probes of nodes(node, f0, f1, ..): every segment of width bits, and its ball of radius one.

    Of two keys that differ in one bit, that with the bit set reaches the other by clearing it: only such probes are made.
    """
    one = F.lit(1).cast("long")
    keys = [F.shiftrightunsigned(F.col(f"f{w}"), shift).bitwiseAND(F.lit((1 << width) - 1)) for w in range(words) for shift in range(0, BITS, width)]
    names = [f"f{i}" for i in range(words)]
    tables = F.explode(F.array(*[F.struct(F.lit(t).alias("tab"), k.alias("key")) for t, k in enumerate(keys)]))
    stored = prints.select("node", *names, tables.alias("t")).select("t.tab", "t.key", "node", *names)
    power = lambda b: F.call_function("shiftleft", one, b)
    bits = F.sequence(F.lit(0), F.lit(width - 1))
    ball = F.transform(F.filter(bits, lambda b: F.col("key").bitwiseAND(power(b)) != 0), lambda b: F.col("key") - power(b))
    spread = F.explode(F.concat(F.array(F.struct(F.col("key").alias("key"), F.lit(True).alias("held"))), F.transform(ball, lambda k: F.struct(k.alias("key"), F.lit(False).alias("held")))))
    return stored.select("tab", "node", *names, spread.alias("p")).select("tab", "p.key", "p.held", "node", *names)


def links(prints: DataFrame, radius: int = 3) -> DataFrame:
    """Links (src, dst) between distinct 64-bit fingerprints (column fingerprint) at distance radius or less.

    Two segments of 32 bits: a pair at distance 3 or less differs by at most one bit in one of them. Links join exactly
    what all pairs would join; a large bucket adds at most one for each of its rows.
    """
    if radius > 3:
        raise ValueError("two segments with balls of radius one find distances up to 3")
    return bucket_links(_buckets(prints.select(F.col("fingerprint").alias("node"), F.col("fingerprint").alias("f0")), 1, 32), 1, radius)


def near_components(prints: DataFrame, radius: int = 3) -> DataFrame:
    """prints(id, fingerprint) -> (fingerprint, component_id): the smallest id of all rows whose fingerprints connect.

    Null ids take part with their fingerprint but are never a component's id. Rows of one fingerprint are one node,
    so groups of copies cost one row each.
    """
    nodes = staged(prints.groupBy("fingerprint").agg(F.min("id").alias("low")), "prints")
    roots = components(links(nodes, radius))
    joined = nodes.join(roots, nodes.fingerprint == roots.node, "left").select("fingerprint", "low", F.coalesce("root", "fingerprint").alias("root"))
    lowest = joined.groupBy("root").agg(F.min("low").alias("component_id"))
    return joined.join(lowest, "root").select("fingerprint", "component_id")


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text: str = "text", radius: int = 3) -> DataFrame:
    """One row per row of df: (id_col, fingerprint long, component_id).

    Nulls and wordless texts share fingerprint 0 and link like any other. Repeated rows give repeated results; an
    empty table gives none. Only the id and text columns are read, so extra columns never clash.
    """
    prints = staged(fingerprints(df.select(F.col(id_col).alias("id"), F.col(text).alias("text"))).select("id", "fingerprint"), "fingerprints")
    return prints.join(near_components(prints, radius), "fingerprint").select(F.col("id").alias(id_col), "fingerprint", "component_id")


def op8_simhash(spark, sf_dir: str) -> DataFrame:
    """Near-duplicate components of every document."""
    out = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fingerprint")), 16, "0").alias("fingerprint"), "component_id")
