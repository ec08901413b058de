"""Groups of texts whose sets of five-word shingles are alike: SimHash fingerprints link first, MinHash bands find what these leave, exact Jaccard similarity decides."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, batch, keep_only, release, staged, tidy, utf8
from .components import components, forest
from .simhash import links as fingerprint_links
from .simhash import simhash

SHINGLE, LEAST = 5, 0.8
#: Bands of ROWS minima: a pair at 0.8 misses all with (1 - 0.8^5)^30 = 7e-6.
BANDS, ROWS = 30, 5
#: Buckets up to this size compare all pairs at once; larger ones compare with PIVOTS of their rows first, up to ROUNDS times.
SMALL, PIVOTS, ROUNDS = 32, 4, 2
#: Rows, and bytes of sets, of a block of a crowded bucket.
CROWD, CROWD_BYTES = 512, 1 << 22
_r = np.random.default_rng(11)
FLIPS, FACTORS, MIX = (_r.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1) for n in (BANDS * ROWS, BANDS * ROWS, ROWS))


def shingles(text: str | None) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles; a text of SHINGLE words or fewer is one, one without words has none."""
    words = utf8(text).translate(LOWER).split()
    if not words:
        return np.empty(0, np.uint64)
    grams = {b" ".join(words)} if len(words) <= SHINGLE else set(map(b" ".join, zip(*(words[i:] for i in range(SHINGLE)), strict=False)))
    return np.unique(np.frombuffer(b"".join([xxhash.xxh3_64_digest(g) for g in grams]), ">u8").astype(np.uint64))


def band_keys(grams: np.ndarray) -> np.ndarray:
    """One signed key a band of a set that is not empty."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(grams), 2048):
        x = (grams[lo : lo + 2048, None] ^ FLIPS) * FACTORS
        x ^= x >> np.uint64(31)
        np.minimum(least, (x * FACTORS[::-1]).min(0), out=least)
    mixed = ((least.reshape(BANDS, ROWS) ^ (least.reshape(BANDS, ROWS) >> np.uint64(29))) * MIX).sum(1, dtype=np.uint64)
    mixed = (mixed ^ np.arange(BANDS, dtype=np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
    return (mixed ^ (mixed >> np.uint64(32))).view(np.int64)


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / max(len(a) + len(b) - both, 1)


def _verified(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The pairs (src, dst) whose sets are at least so alike, staged."""
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def run(batches):
        keep_only("alike")
        for b in batches:
            src, dst, one, two = (b.column(i).to_pylist() for i in range(4))
            ok = [jaccard(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) >= least for x, y in zip(one, two, strict=True)]
            yield batch({"src": [x for x, k in zip(src, ok, strict=True) if k], "dst": [x for x, k in zip(dst, ok, strict=True) if k]}, schema)

    met = pairs.distinct().join(sets.toDF("src", "one"), "src").join(sets.toDF("dst", "two"), "dst").select("src", "dst", "one", "two")
    return staged(met.mapInArrow(tidy(run), "src long, dst long"), "alike-links")


def _links_of(left: list[tuple], right: list[tuple], least: float) -> list[tuple[int, int]]:
    """Links that join the components of left and right rows (node, comp, sorted hashes) so alike: one for each two that they join."""
    ids = np.unique(np.concatenate([g for *_, g in left] + [g for *_, g in right]), return_inverse=True)[1]
    lens = np.array([len(g) for *_, g in left] + [len(g) for *_, g in right])
    ends = np.cumsum(lens)
    split = int(ends[len(left) - 1])
    there, starts, sizes = ids[split:], (ends - lens)[len(left) :] - split, lens[len(left) :]
    here, root, out = np.zeros(int(ids.max()) + 1, np.int32), {}, []

    def find(c):
        while root.setdefault(c, c) != c:
            root[c] = c = root[root[c]]
        return c

    for k, (node, comp, _) in enumerate(left):
        mine = ids[ends[k] - lens[k] : ends[k]]
        here[mine] = 1
        both = np.add.reduceat(here[there], starts)
        here[mine] = 0
        for j in np.flatnonzero(both / (len(mine) + sizes - both) >= least).tolist():
            a, b = find(comp), find(right[j][1])
            if a != b:
                root[a] = b
                out.append((min(node, right[j][0]), max(node, right[j][0])))
    return out


def _crowds(apart: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Links of buckets whose rows (key, node, n, comp, top) are in several components, staged.

    Of two rows apart one is outside the bucket's largest component: blocks of those rows meet blocks of all rows, by
    their whole sets, in a task each. Pairs never become rows; links do, one for each two components that they join.
    """
    parts = int(apart.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    odd = F.col("comp") != F.col("top")
    blocks = lambda rows, grams: F.greatest(F.ceil(rows / CROWD), F.ceil(grams * 8 / CROWD_BYTES), F.lit(1)).cast("int")
    sized = apart.groupBy("key").agg(blocks(F.count_if(odd), F.coalesce(F.sum(F.when(odd, F.col("n"))), F.lit(0))).alias("lefts"), blocks(F.count("*"), F.sum("n")).alias("rights"))
    # a node meets its set once, with all of its buckets (BANDS at most) beside it
    mine = apart.join(sized, "key").groupBy("node").agg(F.first("comp").alias("comp"), F.collect_list(F.struct("key", "lefts", "rights", odd.alias("odd"))).alias("of"))
    rows = mine.join(sets.toDF("node", "grams"), "node").select("node", "comp", "grams", F.explode("of").alias("o")).select("node", "comp", "grams", "o.*")
    block = lambda count: F.pmod(F.xxhash64("node", F.lit(3)), F.col(count)).cast("int")
    every = lambda count: F.sequence(F.lit(0), F.col(count) - 1)
    place = lambda left, right, side: F.struct(left.alias("l"), right.alias("r"), F.lit(side).alias("side"))
    lefts = F.when(F.col("odd"), F.transform(every("rights"), lambda r: place(block("lefts"), r, 0)))
    rights = F.transform(every("lefts"), lambda l: place(l, block("rights"), 1))  # noqa: E741
    placed = rows.select("key", F.explode(F.concat(F.coalesce(lefts, F.slice(rights, 1, 0)), rights)).alias("p"), "node", "comp", "grams")
    dealt = placed.select("key", "p.l", "p.r", "p.side", "node", "comp", "grams").repartition(parts, "key", "l", "r").sortWithinPartitions("key", "l", "r", "side")
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def run(batches):
        now, held = None, ([], [])

        def done():
            links = _links_of(*held, least) if held[0] and held[1] else []
            if links:
                yield batch(dict(zip(schema.names, zip(*links, strict=True), strict=True)), schema)

        for b in batches:
            for key, left, right, side, node, comp, grams in zip(*(b.column(i).to_pylist() for i in range(7)), strict=True):
                if (key, left, right) != now:
                    yield from done()
                    now, held = (key, left, right), ([], [])
                held[side].append((node, comp, np.frombuffer(grams, np.uint64)))
        yield from done()

    return staged(dealt.mapInArrow(tidy(run), "src long, dst long"), "alike-crowds")


def _fingerprint_pairs(nodes: DataFrame) -> DataFrame:
    """Pairs (src, dst) of nodes by operator 8: fingerprints at 3 or fewer differing bits, by their least nodes, and nodes of one fingerprint with its least."""
    prints = staged(nodes.groupBy("fingerprint").agg(F.min("node").alias("low")), "alike-fingerprints")
    same = nodes.join(prints, "fingerprint").where("node <> low").select(F.col("low").alias("a"), F.col("node").alias("b"))
    one, two = prints.toDF("src", "a"), prints.toDF("dst", "b")
    near = fingerprint_links(prints).join(one, "src").join(two, "dst").select("a", "b")
    return same.union(near).select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))


def alike_groups(df: DataFrame, least: float = LEAST, text: str = "text", small: int = SMALL) -> DataFrame:
    """df(uid, text) -> (uid, group): rows joined by links of Jaccard similarity least or more of their shingle sets; group is the smallest uid.

    Equal sets are one node. Operator 8's fingerprints link nodes first, as far as their sets bear it out. Every pair that
    shares a MinHash bucket is then compared by its whole sets (as 64-bit hashes), unless other links join it already: in
    a large bucket all meet a few pivots, and what these leave apart is compared block by block.
    """
    kind = pa.schema([("uid", pa.int64()), ("d0", pa.int64()), ("d1", pa.int64()), ("n", pa.int64()), ("fingerprint", pa.int64()), ("keys", pa.list_(pa.int64()))])

    def sketch(batches):
        keep_only("alike")
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                texts = part.column(1).to_pylist()
                sets = [shingles(t) for t in texts]
                digest = np.frombuffer(b"".join([xxhash.xxh3_128_digest(s.tobytes()) for s in sets]), np.int64).reshape(-1, 2)
                yield batch({"uid": part.column(0), "d0": np.ascontiguousarray(digest[:, 0]), "d1": np.ascontiguousarray(digest[:, 1]), "n": [len(s) for s in sets], "fingerprint": [simhash(t) for t in texts], "keys": [band_keys(s).tolist() if len(s) else [] for s in sets]}, kind)

    def spelt(batches):
        keep_only("alike")
        for b in batches:
            yield batch({"uid": b.column(0), "grams": [shingles(t).tobytes() for t in b.column(1).to_pylist()]}, pa.schema([("uid", pa.int64()), ("grams", pa.binary())]))

    rows = df.select("uid", text)
    prints = staged(rows.mapInArrow(tidy(sketch), "uid long, d0 long, d1 long, n long, fingerprint long, keys array<long>"), "alike-prints")
    nodes = staged(prints.groupBy("d0", "d1").agg(F.min("uid").alias("node"), F.min_by(F.struct("n", "fingerprint", "keys"), "uid").alias("x")).select("d0", "d1", "node", "x.*"), "alike-nodes")
    bands = nodes.select("node", "n", F.explode("keys").alias("key"))
    buckets = met = staged(bands.join(bands.groupBy("key").agg(F.count("*").alias("m")).where("m > 1"), "key"), "alike-buckets")
    sets = staged(rows.join(met.select(F.col("node").alias("uid")).distinct(), "uid", "left_semi").mapInArrow(tidy(spelt), "uid long, grams binary"), "alike-sets")

    def pairs(a: DataFrame, b: DataFrame, apart: str) -> DataFrame:
        """Pairs of one bucket whose sizes allow the similarity."""
        both = a.alias("a").join(b.alias("b"), "key").where(apart).where(F.least("a.n", "b.n") >= F.greatest("a.n", "b.n") * (least - 1e-9))
        return both.select(F.least("a.node", "b.node").alias("src"), F.greatest("a.node", "b.node").alias("dst"))

    found = [forest(_verified(_fingerprint_pairs(nodes), sets, least))]
    known = staged(components(found[0]), "alike-roots")
    met = met.join(known, "node", "left").select("key", "node", "n", "m", F.coalesce("root", "node").alias("comp"))
    few, many = met.where(F.col("m") <= small), met.where(F.col("m") > small)
    found.append(forest(_verified(pairs(few, few, "a.node < b.node and a.comp <> b.comp"), sets, least)))
    # a text that others were made from shares more of their buckets than they do of each other's
    many = many.groupBy("node").agg(F.first("n").alias("n"), F.first("comp").alias("comp"), F.sum("m").alias("weight"), F.collect_list("key").alias("keys"))
    many = staged(many.select(F.explode("keys").alias("key"), "node", "n", "weight", "comp"), "alike-crowds")
    open_rows, turn = many, 0
    crowded = not many.isEmpty()
    while crowded:
        share = F.pmod(F.xxhash64("node", F.lit(turn)), F.lit(PIVOTS))
        pivot = F.max_by(F.struct("node", "n", "comp"), F.struct("weight", F.xxhash64("node", F.lit(turn))))
        chosen = open_rows.groupBy("key", share.alias("share")).agg(pivot.alias("p")).select("key", "p.node", "p.n", "p.comp")
        found.append(_verified(pairs(open_rows, chosen, "a.comp <> b.comp"), sets, least))
        before, found = found, [forest(_union(found))]
        release(*before)
        roots = staged(components(found[0]), "alike-roots")
        now = many.drop("comp").join(roots, "node", "left").select("key", "node", "n", "weight", F.coalesce("root", "node").alias("comp"))
        parts = staged(now.groupBy("key", "comp").agg(F.count("*").alias("c")), "alike-parts")
        largest = parts.groupBy("key").agg(F.max_by("comp", F.struct("c", "comp")).alias("top"), F.sum("c").alias("m"), F.count("*").alias("parts")).where("parts > 1")
        apart = staged(now.join(largest, "key").select("key", "node", "n", "weight", "comp", "top", "m"), "alike-open")
        rest, rows_left = apart.agg(F.coalesce(F.sum(F.when(F.col("comp") != F.col("top"), F.col("m"))), F.lit(0)), F.count("*")).first()
        open_rows, turn = apart, turn + 1
        if rows_left == 0:
            break
        if turn == ROUNDS or rest <= PIVOTS * rows_left:
            found.append(_crowds(apart, sets, least))
            break
    roots = components(forest(_union(found)))
    grouped = nodes.join(roots, "node", "left").select("d0", "d1", F.coalesce("root", "node").alias("group"))
    out = staged(prints.join(grouped, ["d0", "d1"]).select("uid", "group"), "alike-groups")
    release(prints, nodes, buckets, sets, *found)
    return out


def _union(tables: list[DataFrame]) -> DataFrame:
    out = tables[0]
    for t in tables[1:]:
        out = out.union(t)
    return out
