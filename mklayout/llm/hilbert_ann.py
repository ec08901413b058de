"""Approximate nearest neighbours by shifted space-filling curves: several Hilbert orders, windows of neighbours, exact rerank.

Windows hold vectors of one byte a component with a bound of what that leaves out: only rows that could still be among
a query's nearest are fetched and measured exactly.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batch, release, staged

#: Curves, projected dimensions and bits of a coordinate; keys need DIMS * BITS < 63 bits.
CURVES, DIMS, BITS, SEED = 64, 12, 4, 7
#: Half a window is REACH * n ** POWER places, LEAST at least. Rows of a block.
REACH, POWER, LEAST, BLOCK = 0.085, 0.7, 48, 1024


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Places of integer cells (n, d) on the Hilbert curve, by J. Skilling's transposed form (2004)."""
    x = np.ascontiguousarray(cells.T.astype(np.int64))
    d = len(x)
    for level in range(bits - 1, 0, -1):
        low = (1 << level) - 1
        for i in range(d):
            high = (x[i] >> level & 1).astype(bool)
            swap = np.where(high, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(high, low, swap)
            x[i] ^= swap
    for i in range(1, d):
        x[i] ^= x[i - 1]
    fix = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        fix ^= np.where(x[-1] >> level & 1, (1 << level) - 1, 0)
    x ^= fix
    key = np.zeros_like(fix)
    for level in range(bits - 1, -1, -1):
        for i in range(d):
            key = key << 1 | x[i] >> level & 1
    return key


class Curves:
    """Seeded projections and shifts; the scale comes from all rows' moments."""

    def __init__(self, size: int, spread: float, centre: np.ndarray, curves: int = CURVES, dims: int = DIMS, bits: int = BITS, seed: int = SEED):
        r = np.random.default_rng(seed)
        self.dims, self.bits = min(dims, size), bits
        self.frames = [np.linalg.qr(r.normal(size=(size, self.dims)))[0] for _ in range(curves)]
        self.shifts = [r.uniform(0, 1, self.dims) for _ in range(curves)]
        self.spread, self.centre = spread or 1.0, centre

    def keys(self, vectors: np.ndarray):
        """(curve, places) of each curve in turn. Coordinates go through a bell's distribution, so that cells fill evenly, and each curve's grid is shifted by up to a cell."""
        top = 1 << self.bits
        x = (vectors - self.centre) / self.spread
        for c, (f, s) in enumerate(zip(self.frames, self.shifts, strict=True)):
            y = x @ f
            even = 0.5 * (1 + np.tanh(0.7978845608 * (y + 0.044715 * y**3)))
            yield c, hilbert_keys(np.clip(even * (top - 1) + s, 0, top - 1), self.bits)


def coarse(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(one byte a component, what a byte's step stands for, distance of the vector to its coarse form) of each row."""
    step = np.maximum(np.abs(x).max(1) / 127, np.finfo(np.float64).tiny)
    small = np.rint(x / step[:, None]).astype(np.int8)
    return small, step, np.sqrt(((x - small * step[:, None]) ** 2).sum(1)) * (1 + 1e-9) + 1e-300


def usable(df: DataFrame, id_col: str, vector: str) -> DataFrame:
    """(uid, vec_id, vector as float64 bytes, zeros without sign): rows that take part; uid numbers rows, as ids may repeat."""
    v = F.col(vector)
    sound = v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = df.where(F.coalesce(sound, F.lit(False))).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("vector"))
    schema = pa.schema([("uid", pa.int64()), ("vec_id", pa.int64()), ("size", pa.int32()), ("vector", pa.binary())])

    def run(batches):
        uid = TaskContext.get().partitionId() << 40
        for b in batches:
            raw = [np.asarray(x, np.float64) + 0.0 for x in b.column(1).to_numpy(zero_copy_only=False)]
            yield batch({"uid": range(uid, uid + len(raw)), "vec_id": b.column(0), "size": [len(x) for x in raw], "vector": [x.tobytes() for x in raw]}, schema)
            uid += len(raw)

    return staged(rows.mapInArrow(run, "uid long, vec_id long, size int, vector binary"), "vectors")


def _matrix(column: pa.Array, size: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.float64).reshape(-1, size)


def _moments(rows: DataFrame, size: int):
    def run(batches):
        n, s, q = 0, np.zeros(size), 0.0
        for b in batches:
            x = _matrix(b.column(0), size)
            n, s, q = n + len(x), s + x.sum(0), q + float((x * x).sum())
        yield pa.RecordBatch.from_pydict({"n": [n], "s": [s.tolist()], "q": [q]})

    parts = rows.select("vector").mapInArrow(run, "n long, s array<double>, q double")  # a row for each partition
    total = parts.agg(F.sum("n").alias("n"), F.sum("q").alias("q"), *[F.sum(F.col("s")[i]).alias(f"s{i}") for i in range(size)]).first()
    n = total.n or 0
    centre = np.array([total[f"s{i}"] or 0.0 for i in range(size)]) / max(n, 1)
    return n, centre, math.sqrt(max(0.0, (total.q or 0.0) / max(n, 1) - float(centre @ centre)) / size)


def _hopeful(query: np.ndarray, slack: float, rows: np.ndarray, slacks: np.ndarray, k: int):
    """(numbers, least and greatest distance) of the rows that may be among the k nearest of these, from coarse vectors."""
    far = np.sqrt(((rows - query) ** 2).sum(1))
    low, high = np.maximum(far - slack - slacks, 0) * (1 - 1e-9), (far + slack + slacks) * (1 + 1e-9)
    keep = np.flatnonzero(low <= np.partition(high, k - 1)[k - 1]) if len(high) > k else np.arange(len(high))
    return keep, low[keep], high[keep]


def search(df: DataFrame, is_query, k: int = 10, id_col: str = "vec_id", vector: str = "embedding", curves: int = CURVES, reach: float = REACH, least: int = LEAST, seed: int = SEED) -> DataFrame:
    """(query_id, rank from 1, vec_id, score): each query row's k nearest rows found, by Euclidean distance in doubles.

    Vectors that are null, zero or hold null or non-finite components take no part, nor do those of another size than
    the commonest. A query is never its own neighbour, but a row that repeats its id and vector is one. Every curve
    orders the n distinct vectors; a query's vector meets those at most max(least, reach * n ** POWER) places away on each
    curve, and the nearest stand for the k + 1 least ids of their rows. Fewer rows than k give all of them.
    """
    spark = df.sparkSession
    all_rows = usable(df, id_col, vector)
    common = all_rows.groupBy("size").count().orderBy(F.desc("count"), "size").first()
    out = "query_id long, rank int, vec_id long, score double"
    if common is None:
        return spark.createDataFrame([], out)
    size = common["size"]
    sized = all_rows.where(F.col("size") == size)
    queries = sized.where(is_query)
    # the k + 1 least rows of each distinct vector; the first one's uid names the vector
    within = Window.partitionBy("vector").orderBy("vec_id", "uid")
    upto = within.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    members = staged(sized.select("uid", "vec_id", "vector", F.row_number().over(within).alias("r"), F.first("uid").over(upto).alias("name")).where(F.col("r") <= k + 1), "members")
    wanted = queries.select("vector").distinct().withColumn("ask", F.lit(True))
    rows = staged(members.where("r = 1").join(wanted, "vector", "left").select("uid", "vector", F.coalesce("ask", F.lit(False)).alias("ask")), "distinct")
    n, centre, spread = _moments(rows, size)
    half = max(least, math.ceil(reach * n**POWER))
    plan = Curves(size, spread, centre, curves, seed=seed)
    shape = [("uid", pa.int64()), ("small", pa.binary()), ("step", pa.float64()), ("off", pa.float64()), ("ask", pa.bool_())]
    placed, shape_sql = pa.schema([("curve", pa.int32()), ("key", pa.int64()), *shape]), "uid long, small binary, step double, off double, ask boolean"

    def place(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                p = b.slice(lo, 2000)
                x = _matrix(p.column(1), size)
                small, step, off = coarse(x)
                small = pa.array([r.tobytes() for r in small], pa.binary())
                for c, keys in plan.keys(x):
                    yield batch({"curve": pa.array(np.full(p.num_rows, c, np.int32)), "key": pa.array(keys), "uid": p.column(0), "small": small, "step": pa.array(step), "off": pa.array(off), "ask": p.column(2)}, placed)

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = staged(rows.select("uid", "vector", "ask").mapInArrow(place, f"curve int, key long, {shape_sql}"), "keys")
    sorted_rows = keyed.repartitionByRange(parts, "curve", "key", "uid").sortWithinPartitions("curve", "key", "uid")
    ranked = pa.schema([("part", pa.int32()), ("curve", pa.int32()), ("at", pa.int64()), *shape])

    def number(batches):
        part, last, at = TaskContext.get().partitionId(), -1, 0
        for b in batches:
            c = b.column(0).to_numpy()
            first = np.flatnonzero(np.r_[True, c[1:] != c[:-1]])
            place = np.arange(len(c)) - np.repeat(first, np.diff(np.r_[first, len(c)]))
            if c[0] == last:
                place[: first[1] if len(first) > 1 else len(c)] += at
            last, at = c[-1], place[-1] + 1
            yield batch({"part": pa.array(np.full(len(c), part, np.int32)), "curve": b.column(0), "at": pa.array(place), **{name: b.column(i + 2) for i, (name, _) in enumerate(shape)}}, ranked)

    held = staged(sorted_rows.mapInArrow(number, f"part int, curve int, at long, {shape_sql}"), "curves")
    release(keyed)
    # one row for each partition and curve in it: partitions plus curves at most
    sizes = held.groupBy("curve", "part").agg(F.count("*").alias("n"))
    before = Window.partitionBy("curve").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("curve", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    places = held.join(F.broadcast(offsets), ["curve", "part"]).withColumn("at", F.col("at") + F.col("base"))
    columns = ["at", "uid", "small", "step", "off"]
    blocks = places.select("curve", (F.col("at") / BLOCK).cast("long").alias("block"), F.lit(0).alias("kind"), *columns)
    top = (n - 1) // BLOCK
    windows = F.sequence(F.greatest(((F.col("at") - half) / BLOCK).cast("long"), F.lit(0)), F.least(((F.col("at") + half) / BLOCK).cast("long"), F.lit(top)))
    asked = places.where("ask").select("curve", F.explode(windows).alias("block"), F.lit(1).alias("kind"), *columns)
    dealt = blocks.union(asked).repartition(parts, "curve", "block").sortWithinPartitions("curve", "block", "kind", "at")
    found = pa.schema([("q", pa.int64()), ("uid", pa.int64()), ("low", pa.float64()), ("high", pa.float64())])

    def match(batches):
        now, parted = None, []
        for b in batches:
            curve, block, kind = (b.column(i).to_numpy() for i in range(3))
            cut = np.flatnonzero(np.r_[True, (curve[1:] != curve[:-1]) | (block[1:] != block[:-1]) | (kind[1:] != kind[:-1])])
            for lo, hi in zip(cut, np.r_[cut[1:], len(curve)], strict=True):
                where, p = (curve[lo], block[lo]), b.slice(int(lo), int(hi - lo))
                if where != now:
                    now, parted = where, []
                at, uid, step, off = (p.column(i).to_numpy() for i in (3, 4, 6, 7))
                x = np.frombuffer(b"".join(p.column(5).to_pylist()), np.int8).reshape(-1, size) * step[:, None]
                if kind[lo] == 0:
                    parted.append((at, uid, x, off))
                    continue
                ra, ru, rx, ro = map(np.concatenate, zip(*parted, strict=True))
                got = []
                for i, (first, last) in enumerate(zip(np.searchsorted(ra, at - half), np.searchsorted(ra, at + half, side="right"), strict=True)):
                    here = np.arange(first, last)
                    here = here[ru[here] != uid[i]]
                    if len(here):
                        keep, low, high = _hopeful(x[i], off[i], rx[here], ro[here], k)
                        got.append((np.full(len(keep), uid[i]), ru[here[keep]], low, high))
                if got:
                    yield batch(dict(zip(found.names, map(np.concatenate, zip(*got, strict=True)), strict=True)), found)

    pairs = staged(dealt.mapInArrow(match, "q long, uid long, low double, high double").dropDuplicates(["q", "uid"]), "hopeful")
    enough = pairs.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy("high", "uid"))).where(F.col("r") == k).select("q", F.col("high").alias("most"))
    hopeful = pairs.join(enough, "q", "left").where(F.col("most").isNull() | (F.col("low") <= F.col("most"))).select("q", "uid")
    vectors = rows.select("uid", "vector")
    met = hopeful.join(vectors.withColumnRenamed("vector", "there"), "uid").join(vectors.toDF("q", "here"), "q").select("q", "uid", "here", "there")
    measured = pa.schema([("q", pa.int64()), ("name", pa.int64()), ("score", pa.float64())])

    def measure(batches):
        for b in batches:
            if b.num_rows:
                here, there = _matrix(b.column(2), size), _matrix(b.column(3), size)
                yield batch({"q": b.column(0), "name": b.column(1), "score": pa.array(np.sqrt(((here - there) ** 2).sum(1)))}, measured)

    best = Window.partitionBy("q").orderBy("score", F.col("vec_id").asc_nulls_first(), "uid")
    near = met.mapInArrow(measure, "q long, name long, score double")
    near = near.union(rows.where("ask").select(F.col("uid").alias("q"), F.col("uid").alias("name"), F.lit(0.0).alias("score")))
    spread = near.join(members.select("name", "vec_id", "uid"), "name").withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k + 1)
    lists = spread.groupBy("q").agg(F.sort_array(F.collect_list(F.struct("rank", "vec_id", "uid", "score"))).alias("list"))  # k + 1 at most
    named = lists.join(rows.select(F.col("uid").alias("q"), "vector"), "q").select("vector", "list")
    own = queries.select("uid", F.col("vec_id").alias("query_id"), "vector").join(named, "vector")
    others = F.slice(F.filter("list", lambda x: x["uid"] != F.col("uid")), 1, k)
    return own.select("query_id", F.posexplode(others).alias("at", "hit")).select("query_id", (F.col("at") + 1).alias("rank"), "hit.vec_id", "hit.score")


def op10_hilbert(spark, sf_dir: str) -> DataFrame:
    """Ten neighbours of every hundredth vector."""
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 100 == 0)
