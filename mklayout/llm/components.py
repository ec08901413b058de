"""Connected components of a link table by alternating large-star and small-star rounds."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, release, staged, tidy

#: Links that one task of forest() takes.
FOREST = 250_000


def forest(links: DataFrame) -> DataFrame:
    """links(src, dst), staged: the same components by stars around each task's smallest nodes, at most a link a node and task. Staged links are released."""
    kept = links if getattr(links, "staged_path", None) else staged(links, "links")
    parts = max(1, -(-kept.count() // FOREST))
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def run(batches):
        root: dict[int, int] = {}

        def find(x):
            top = x
            while (up := root.setdefault(top, top)) != top:
                top = up
            while root[x] != top:
                root[x], x = top, root[x]
            return top

        for b in batches:
            for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                x, y = find(x), find(y)
                root[max(x, y)] = min(x, y)
        stars = [(find(x), x) for x in root]
        stars = [(low, x) for low, x in stars if low != x]
        for lo in range(0, len(stars), 50_000):
            src, dst = zip(*stars[lo : lo + 50_000], strict=True)
            yield batch({"src": src, "dst": dst}, schema)

    out = staged(kept.coalesce(parts).mapInArrow(tidy(run), "src long, dst long"), "forest")
    release(kept)
    return out


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """links(src, dst) -> (node, root), root the smallest node of its component; nodes without links are absent.

    Each round is two aggregations over the links, which stay as many as they were or fewer; hubs are pre-aggregated
    because a node only needs its smallest neighbour, never its list of neighbours. Raises if it does not settle.
    """
    def sized(df):
        return staged(df, "links")

    def digest(df):
        row = df.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)")), F.lit(0))).first()
        return row[0], row[1]

    edges = sized(links.where("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct())
    seen = digest(edges)
    for _ in range(max_rounds):
        if seen[0] == 0:
            break
        both = edges.union(edges.select("dst", "src")).toDF("node", "other")
        low = both.groupBy("node").agg(F.least(F.min("other"), F.col("node")).alias("low"))
        large = both.where("other > node").join(low, "node").select(F.col("other").alias("src"), F.col("low").alias("dst")).distinct()
        small_low = large.groupBy("src").agg(F.min("dst").alias("low"))
        small = large.join(small_low, "src")
        small = small.select(F.col("dst").alias("src"), F.col("low").alias("dst")).union(small_low.select("src", F.col("low").alias("dst"))).where("src <> dst").distinct()
        after = sized(small)
        now = digest(after)
        release(edges)
        edges, done = after, now == seen
        seen = now
        if done:
            break
    else:
        raise RuntimeError("components did not settle")
    out = edges.select(F.col("src").alias("node"), F.col("dst").alias("root"))
    return out.union(out.select(F.col("root").alias("node"), "root").distinct())
