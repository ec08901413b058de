from collections import Counter

import numpy as np
import pytest

from mklayout.llm import pipeline as cp
from mklayout.llm.alike import alike_groups


def grams_of(text):
    w = (text or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    """Components of all pairs of exact Jaccard similarity 0.8 or more."""
    sets, root, where = {i: grams_of(t) for i, t in rows}, {i: i for i, _ in rows}, {}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, s in sets.items():
        shared = Counter(j for g in s for j in where.setdefault(g, []))
        for g in s:
            where[g].append(i)
        for j, c in shared.items():
            if 5 * c >= 4 * (len(s) + len(sets[j]) - c):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


def test_pipeline_links_at_the_threshold(spark):
    """Pairs at 0.80 lose the later text, pairs at 0.75 to 0.798 keep both."""
    r = np.random.default_rng(2)
    rows, gone = [], set()
    for k in range(120):
        words = [f"w{x}" for x in r.integers(0, 10**9, 404)]
        extra = 100 if k % 2 == 0 else int(r.integers(101, 134))
        rows += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(words + [f"x{x}" for x in r.integers(0, 10**9, extra)]))]
        if extra == 100:
            gone.add(2 * k + 1)
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = {x.doc_id for x in cp.near_copies_out(spark, docs, "").collect()}
    assert kept == {i for i, _ in rows} - gone


@pytest.mark.parametrize("small", [32, 2])
def test_groups_match_brute_force(spark, small):
    rows = [(x.doc_id, x.text) for x in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()]
    want = brute([x for x in rows if (x[1] or "").split()])
    df = spark.createDataFrame([x for x in rows if x[0] in want], "uid long, text string")
    got = {x.uid: x.group for x in alike_groups(df, small=small).collect()}
    assert got == want and sum(i != g for i, g in got.items()) > 50


def test_large_group_of_near_copies(spark):
    """A third of all rows are copies of one text that each change other words; some are like members, not like the pivot."""
    r = np.random.default_rng(4)
    base = [f"b{x}" for x in range(300)]
    rows = []
    for i in range(150):
        words = list(base)
        for at in r.choice(300, int(r.integers(1, 7)), replace=False):
            words[at] = f"c{r.integers(0, 10**9)}"
        rows.append((i, " ".join(words)))
    rows += [(i, " ".join(f"d{x}" for x in r.integers(0, 10**9, 80))) for i in range(150, 450)]
    got = {x.uid: x.group for x in alike_groups(spark.createDataFrame(rows, "uid long, text string")).collect()}
    assert got == brute(rows)


def test_crowded_buckets_lose_no_link(spark):
    """A family of texts around hidden centres, too many for pairs: components equal those of all pairs."""
    from mklayout.llm.alike import _links_of, jaccard, shingles

    r = np.random.default_rng(4)
    words = ["".join(r.choice(list("abcdefgh"), 6)) for _ in range(900)]
    rows, base = [], list(r.choice(words, 120))
    for i in range(260):
        w = list(base) if i % 2 else base[:60] + list(r.choice(words, 60))
        for _ in range(int(r.integers(0, 7))):
            w[int(r.integers(0, len(w)))] = str(r.choice(words))
        rows.append((i, " ".join(w)))
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in sets:
        for b in range(a):
            if jaccard(sets[a], sets[b]) >= 0.8:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    want = {i: find(i) for i in sets}
    assert 1 < len(set(want.values())) < 260
    for small in (2, 32):
        got = {x.uid: x.group for x in alike_groups(spark.createDataFrame(rows, "uid long, text string"), small=small).collect()}
        assert got == want
    half = [(i, i, sets[i]) for i in range(0, 260, 2)], [(i, i, sets[i]) for i in range(260)]
    links = _links_of(*half, 0.8)
    assert all(jaccard(sets[a], sets[b]) >= 0.8 for a, b in links) and len(links) < 260


def test_fingerprints_link_first(spark):
    """Operator 8's links are the stage's first candidates: all pairs of nodes within 3 bits are joined by them."""
    from mklayout.llm.alike import _fingerprint_pairs

    prints = [(0, 5), (1, 5), (2, 5 ^ 1 << 40), (3, 5 ^ 7 << 50), (4, ~5), (5, 5 ^ 1 << 40 ^ 7 << 30)]
    got = {(r.src, r.dst) for r in _fingerprint_pairs(spark.createDataFrame(prints, "node long, fingerprint long")).collect()}
    assert got == {(0, 1), (0, 2), (0, 3), (2, 5)}


def test_links_shrink_to_a_forest(spark):
    """A group of m near copies leaves m - 1 links in a task, however many pairs were alike."""
    from mklayout.llm.components import components, forest

    pairs = [(a, b) for a in range(60) for b in range(a)] + [(100, 101), (102, 101), (7, 7)]
    stars = forest(spark.createDataFrame(pairs, "src long, dst long").coalesce(1))
    assert sorted(map(tuple, stars.collect())) == [(0, i) for i in range(1, 60)] + [(100, 101), (100, 102)]
    assert {r.node: r.root for r in components(stars).collect()} == {i: 0 for i in range(60)} | {100: 100, 101: 100, 102: 100}
