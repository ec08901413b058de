"""Distributed difference-cover suffix sorting (period three): sampled triples are named, names sorted recursively, the rest merged."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, release, staged, sweep

#: Rows that a task sorts, about: small levels of the recursion take few tasks.
PER_TASK = 300_000
#: Sequences of at most BASE symbols are sorted in one task; places of the second sample class start at HALF.
BASE, HALF = 1 << 12, 1 << 60


def ranked(df: DataFrame, order: list[str], size: int, flag: str | None = None) -> DataFrame:
    """df with at (1, 2, .. in the order of distinct keys) and, with flag, before: flagged rows up to there. By a range sort and partition offsets."""
    spark = df.sparkSession
    n = -(-size // PER_TASK)
    columns = [c for c in df.columns if c != flag]
    rows = df.select(*columns, (F.col(flag) if flag else F.lit(False)).alias("_f")).repartitionByRange(n, *order).sortWithinPartitions(*order)
    kind = pa.schema([*((c, pa.int64()) for c in columns), ("_f", pa.bool_()), ("_p", pa.int32()), ("at", pa.int64()), ("before", pa.int64())])

    def number(batches):
        part, at, before = TaskContext.get().partitionId(), 0, 0
        for b in batches:
            f = b.column(len(columns)).to_numpy(zero_copy_only=False)
            up = before + np.cumsum(f)
            yield batch({**{c: b.column(i) for i, c in enumerate(columns)}, "_f": b.column(len(columns)), "_p": pa.array(np.full(len(f), part, np.int32)), "at": pa.array(at + 1 + np.arange(len(f))), "before": pa.array(up)}, kind)
            at, before = at + len(f), int(up[-1]) if len(f) else before

    out = staged(rows.mapInArrow(number, ", ".join(f"{c} long" for c in columns) + ", _f boolean, _p int, at long, before long"), "ranked")
    offsets, at, before = [], 0, 0
    for r in out.groupBy("_p").agg(F.max("at").alias("n"), F.max("before").alias("m")).orderBy("_p").collect():  # a row for each partition
        offsets.append((r["_p"], at, before))
        at, before = at + r.n, before + r.m
    base = F.broadcast(spark.createDataFrame(offsets or [(0, 0, 0)], "_p int, _a long, _b long"))
    done = out.join(base, "_p").select(*columns, F.col("_f").alias("flag"), (F.col("at") + F.col("_a")).alias("at"), (F.col("before") + F.col("_b")).alias("before"))
    done.held = out
    return done


def _local(seq: DataFrame) -> DataFrame:
    """At most BASE symbols, by prefix doubling in one task."""
    kind = pa.schema([("pos", pa.int64()), ("rank", pa.int64())])

    def run(batches):
        got = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
        if not got:
            return
        pos, sym = map(np.concatenate, zip(*got, strict=True))
        order = np.argsort(pos)
        pos, rank = pos[order], np.unique(sym[order], return_inverse=True)[1].astype(np.int64)
        h = 1
        while len(pos) > 1 and rank.max() + 1 < len(pos):
            at = np.minimum(np.searchsorted(pos, pos + h), len(pos) - 1)
            after = np.where(pos[at] == pos + h, rank[at], -(pos + h) - 1)
            o = np.lexsort((after, rank))
            new = np.r_[0, np.cumsum((rank[o][1:] != rank[o][:-1]) | (after[o][1:] != after[o][:-1]))]
            rank = np.empty_like(rank)
            rank[o] = new
            h *= 2
        yield batch({"pos": pa.array(pos), "rank": pa.array(rank + 1)}, kind)

    return seq.select("pos", "sym").coalesce(1).mapInArrow(run, "pos long, rank long")


def suffix_ranks(seq: DataFrame, base: int = BASE) -> DataFrame:
    """seq(pos, sym >= 0) -> (pos, rank from 1): the order of the suffixes of a sparse sequence.

    pos is unique and below HALF; where pos + 1 is absent a suffix ends, with an end smaller than any symbol and
    different from every other end. A run's suffixes therefore all differ, and ranks are a permutation.
    """
    n = seq.count()
    if n <= base:
        return _local(seq)
    ends = lambda name, k: F.coalesce(F.col(name), -(F.col("pos") + k) - 1)
    # a sampled suffix whose triple ends with its run is followed by a sample at the run's end, so that all ends compare as here
    shifted = seq.select(F.explode(F.array(*[F.struct((F.col("pos") - k).alias("pos"), F.lit(k).alias("k"), "sym") for k in (-3, 0, 1, 2)])).alias("x")).select("x.*")
    at = {k: F.max(F.when(F.col("k") == k, F.col("sym"))) for k in (-3, 0, 1, 2)}
    found = shifted.groupBy("pos").agg(at[0].alias("s0"), at[1].alias("s1"), at[2].alias("s2"), at[-3].alias("back"), F.pmod(F.first("pos"), F.lit(3)).alias("class"))
    found = found.where("s0 is not null or (back is not null and class <> 0)")
    triples = staged(found.select("pos", ends("s0", 0).alias("s0"), ends("s1", 1).alias("s1"), ends("s2", 2).alias("s2"), "class"), "triples")
    held, closing = triples, triples.where("s0 < 0").count()
    sample = triples.where("class <> 0")
    words = staged(sample.select("s0", "s1", "s2").distinct(), "words")
    names = ranked(words, ["s0", "s1", "s2"], n)
    named = staged(sample.select("pos", "s0", "s1", "s2").join(names.select("s0", "s1", "s2", F.col("at").alias("sym")), ["s0", "s1", "s2"]).select("pos", "sym"), "named")
    m = named.count()
    if words.count() == m:
        ranks = named.select("pos", F.col("sym").alias("rank"))
    else:
        third = F.expr("pos div 3")
        deeper = suffix_ranks(named.select((third + F.when(F.col("pos") % 3 == 2, F.lit(HALF)).otherwise(F.lit(0))).alias("pos"), "sym"), base)
        ranks = deeper.select(F.when(F.col("pos") >= HALF, (F.col("pos") - HALF) * 3 + 2).otherwise(F.col("pos") * 3 + 1).alias("pos"), "rank")
        ranks = staged(ranks, "ranks")
        release(deeper)
    ranks = ranks.where(F.col("rank") > closing).select("pos", (F.col("rank") - closing).alias("rank"))  # ends come first
    triples = triples.where("s0 >= 0")
    null = lambda name: F.lit(None).cast("long").alias(name)
    known = triples.select("pos", "s0", "s1", null("r0"), null("r1"), null("r2"))
    for k in range(3):
        known = known.union(ranks.select((F.col("pos") - k).alias("pos"), null("s0"), null("s1"), *[F.col("rank").alias(f"r{j}") if j == k else null(f"r{j}") for j in range(3)]))
    known = known.groupBy("pos").agg(*[F.max(c).alias(c) for c in ("s0", "s1", "r0", "r1", "r2")]).where("s0 is not null")
    known = staged(known.select("pos", "s0", "s1", "r0", ends("r1", 1).alias("r1"), ends("r2", 2).alias("r2"), F.pmod("pos", F.lit(3)).alias("class"), (F.pmod("pos", F.lit(3)) == 0).alias("rest")), "known")
    one = ranked(known.where("class <> 2").select("pos", "s0", "r1", F.coalesce("r0", F.lit(0)).alias("r0"), "rest"), ["s0", "r1"], n, "rest")
    two = ranked(known.where("class <> 1").select("pos", "s0", "s1", "r2", F.coalesce("r0", F.lit(0)).alias("r0"), "rest"), ["s0", "s1", "r2"], n, "rest")
    # a sampled suffix goes after the rest before it; the rest after what both sorts put before it
    sampled = one.where("not flag").select("pos", (F.col("r0") + F.col("before")).alias("rank")).union(two.where("not flag").select("pos", (F.col("r0") + F.col("before")).alias("rank")))
    rest = one.where("flag").select("pos", (F.col("at") - F.col("before")).alias("x")).union(two.where("flag").select("pos", F.col("at").alias("x"))).groupBy("pos").agg(F.sum("x").alias("rank"))
    out = staged(sampled.union(rest), "suffixes")
    release(held, words, names.held, named, known, one.held, two.held)
    del triples, sample, words, names, named, ranks, known, one, two, sampled, rest
    sweep(seq.sparkSession)
    return out


def prefix_classes(seq: DataFrame, ranks: DataFrame) -> DataFrame:
    """pos of the asked suffixes (seq's column ask) that share their first two symbols with a neighbour in suffix order, staged.

    Suffixes with equal prefixes are neighbours: each is compared with the one before it, in ranges of ranks, and the
    classes at the ranges' edges are joined by a row or two for each partition. A class counts if it has two suffixes, one of
    them alone (a context that no other place has): the others' strings are known to repeat.
    """
    spark = seq.sparkSession
    n = max(1, -(-seq.count() // PER_TASK))
    after = seq.select((F.col("pos") - 1).alias("pos"), F.col("sym").alias("next"))
    rows = seq.where("ask").join(ranks, "pos").join(after, "pos").select("rank", "pos", "sym", "next", "alone")
    kind = pa.schema([("pos", pa.int64()), ("part", pa.int32()), ("edge", pa.int32()), ("sym", pa.int64()), ("next", pa.int64()), ("n", pa.int64()), ("any", pa.bool_())])

    def compare(batches):
        got = [b for b in batches if b.num_rows]
        if not got:
            return
        pos, sym, nxt = (np.concatenate([b.column(i).to_numpy() for b in got]) for i in (1, 2, 3))
        alone = np.concatenate([b.column(4).to_numpy(zero_copy_only=False) for b in got])
        new = np.r_[True, (sym[1:] != sym[:-1]) | (nxt[1:] != nxt[:-1])]
        first = np.flatnonzero(new)
        size, some = np.diff(np.r_[first, len(pos)]), np.add.reduceat(alone.astype(np.int64), first) > 0
        edge = np.zeros(len(first), np.int32)
        edge[-1] |= 2
        edge[0] |= 1
        run = np.cumsum(new) - 1
        part = TaskContext.get().partitionId()
        keep = np.flatnonzero((edge[run] > 0) | ((size[run] > 1) & some[run]))
        for lo in range(0, len(keep), 100_000):
            k = keep[lo : lo + 100_000]
            r = run[k]
            yield batch({"pos": pa.array(pos[k]), "part": pa.array(np.full(len(k), part, np.int32)), "edge": pa.array(edge[r]), "sym": pa.array(sym[k]), "next": pa.array(nxt[k]), "n": pa.array(size[r]), "any": pa.array(some[r])}, kind)

    done = staged(rows.repartitionByRange(n, "rank").sortWithinPartitions("rank").mapInArrow(compare, "pos long, part int, edge int, sym long, next long, n long, any boolean"), "classes")
    edges = done.where("edge > 0").groupBy("part", "edge").agg(*[F.first(c).alias(c) for c in ("sym", "next", "n", "any")]).orderBy("part", "edge").collect()  # two rows for each partition
    joined: dict[int, list] = {}
    runs: list[list] = []
    for e in edges:
        if runs and runs[-1][0] == (e.sym, e.next):
            runs[-1][1] += e.n
            runs[-1][2] |= e.any
        else:
            runs.append([(e.sym, e.next), e.n, e.any])
        joined[(e.part, e.edge)] = runs[-1]
    table = spark.createDataFrame([(p, k, r[1] > 1 and r[2]) for (p, k), r in joined.items()] or [(-1, 0, False)], "part int, edge int, counts boolean")
    out = done.join(F.broadcast(table), ["part", "edge"], "left").where(F.col("counts") | (F.col("edge") == 0)).select("pos")
    out.staged_path = done.staged_path
    return out
