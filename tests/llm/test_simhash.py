import numpy as np
import xxhash
from pyspark.sql import functions as F

from mklayout.llm.simhash import _buckets, bucket_links, dealt_buckets, links, near_components, near_duplicates, op8_simhash, simhash


def brute(rows):
    prints = {i: simhash(t) & (2**64 - 1) for i, t in rows}
    root = {i: i for i in prints}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(prints)
    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 3:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (f"{prints[i]:016x}", find(i)) for i in ids}


def test_fingerprint_by_hand():
    assert simhash(None) == simhash(" \t\n") == 0
    h = xxhash.xxh64_intdigest(b"one two", 42)
    assert simhash("One TWO") & (2**64 - 1) == h
    hs = [xxhash.xxh64_intdigest(x, 42) for x in (b"a b c", b"b c d", b"b c d"[:5])]
    hs = [hs[0], hs[1]]
    want = sum(1 << j for j in range(64) if 2 * sum(h >> j & 1 for h in hs) > 2)
    assert simhash("a b c d") & (2**64 - 1) == want


def test_query_matches_brute_force(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in op8_simhash(spark, sf).collect()}
    assert got == brute(rows)


def test_components_of_random_balls(spark):
    r = np.random.default_rng(3)
    centres = r.integers(-(2**63), 2**63, 12)
    prints = []
    for c in centres:
        for _ in range(30):
            x = int(c)
            for b in r.choice(64, r.integers(0, 5), replace=False):
                x ^= 1 << int(b)
            prints.append((x + 2**63) % 2**64 - 2**63)
    rows = list(enumerate(prints))
    got = {x.fingerprint: x.component_id for x in near_components(spark.createDataFrame(rows, "id long, fingerprint long")).collect()}
    fps = sorted(set(prints))
    low = {f: min(i for i, p in rows if p == f) for f in fps}
    comp = {f: f for f in fps}

    def find(f):
        while comp[f] != f:
            f = comp[f]
        return f

    for a in fps:
        for b in fps:
            if a < b and ((a ^ b) & (2**64 - 1)).bit_count() <= 3:
                x, y = find(a), find(b)
                comp[max(x, y)] = min(x, y)
    groups = {}
    for f in fps:
        groups.setdefault(find(f), []).append(low[f])
    assert got == {f: min(groups[find(f)]) for f in fps}


def test_edge_cases(spark):
    rows = [(1, None, "x"), (2, "", "x"), (3, "same words here now", "x"), (3, "same words here now", "x"), (None, "SAME words here now", "x"), (4, "w " * 50000, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, fingerprint string")
    got = sorted(((r.doc_id or -1), r.component_id) for r in near_duplicates(df).collect())
    assert got == [(-1, 3), (1, 1), (2, 1), (3, 3), (3, 3), (4, 4)]
    assert near_duplicates(df.where(F.lit(False))).count() == 0
    assert links(spark.createDataFrame([], "fingerprint long")).count() == 0


def test_large_buckets_are_dealt_in_parts(spark):
    """300 fingerprints of one upper segment: no two parts together pass three times the bound, and links join the same."""
    r = np.random.default_rng(12)
    lower = np.unique(r.integers(0, 2**12, 300) << 4 | 5)
    prints = [(7 << 32) + int(x) for x in lower]
    rows = _buckets(spark.createDataFrame([(p,) for p in prints], "node long").withColumn("f0", F.col("node")), 1, 32)
    dealt = dealt_buckets(rows, 32)
    assert rows.groupBy("tab", "key").count().agg(F.max("count")).first()[0] > 200
    assert dealt.groupBy("tab", "key", "sub").count().agg(F.max("count")).first()[0] <= 3 * 32

    def joined(pairs):
        root = {p: p for p in prints}

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in pairs:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
        return {p: find(p) for p in prints}

    for radius in (1, 2):
        want = joined([(a, b) for a in prints for b in prints if a < b and (a ^ b).bit_count() <= radius])
        assert joined([(x.src, x.dst) for x in bucket_links(rows, 1, radius, 32).collect()]) == want
