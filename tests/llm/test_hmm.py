import math
import zlib
from collections import Counter
from itertools import product

import numpy as np
from pyspark.sql import functions as F

from mklayout.llm.hmm_lm import Model, _pieces, op9_hmm, score, tokens


def test_forward_and_counts_by_enumeration():
    r = np.random.default_rng(0)
    k, n = 3, 4
    norm = lambda x, a: x / x.sum(a, keepdims=True)
    m = Model(norm(r.random(k), 0), norm(r.random((k, k)), 1), norm(r.random((n, k)), 0))
    flat, lens = r.integers(0, n, 9), np.array([4, 5])
    starts = np.array([0, 4])
    got = m.forward(flat, starts, lens)
    want, counts = [], [np.zeros(k), np.zeros((k, k)), np.zeros((n, k))]
    for s, ln in zip(starts, lens):
        seq, total, part = flat[s : s + ln], 0.0, [np.zeros(k), np.zeros((k, k)), np.zeros((n, k))]
        for path in product(range(k), repeat=ln):
            p = m.start[path[0]]
            for t, j in enumerate(path):
                p *= m.emit[seq[t], j] * (m.move[path[t - 1], j] if t else 1)
            total += p
            part[0][path[0]] += p
            for t, j in enumerate(path):
                part[2][seq[t], j] += p
                if t:
                    part[1][path[t - 1], j] += p
        want.append(math.log10(total))
        counts = [a + b / total for a, b in zip(counts, part)]
    assert np.allclose(got, want)
    s, mv, e, like = m.expect(flat, starts, lens)
    assert np.allclose(s, counts[0]) and np.allclose(mv, counts[1]) and np.allclose(e, counts[2]) and np.isclose(like, sum(want))


def test_likelihood_rises():
    r = np.random.default_rng(1)
    seqs = [r.integers(0, 5, 50) if i % 2 else r.integers(5, 10, 40) for i in range(40)]
    flat, lens = np.concatenate(seqs), np.array([len(x) for x in seqs])
    starts, m, likes = np.cumsum(lens) - lens, Model.fresh(np.full(10, 0.1), 2), []
    for _ in range(15):
        *counts, like = m.expect(flat, starts, lens)
        likes.append(like)
        m = m.improved(*counts)
    assert all(b > a - 1 for a, b in zip(likes, likes[1:])) and likes[-1] > likes[0] + 100


def test_pieces():
    s, n, left, right = _pieces(np.array([3, 600, 1, 256]), np.array([True, True, False, True]))
    assert left.tolist() == [0, 0, 24, 24, 0] and right.tolist() == [0, 24, 24, 0, 0]
    assert (s + left).tolist() == [0, 3, 259, 515, 604] and (n - left - right).tolist() == [3, 256, 256, 88, 256]


def test_pieces_count_as_whole_sequences():
    """Counts of pieces with their surroundings are those of the whole sequences, moves across the cuts included."""
    r = np.random.default_rng(5)
    k, n = 4, 12
    move = np.full((k, k), 0.1) + np.eye(k) * 0.6
    m = Model(np.full(k, 1 / k), move / move.sum(1, keepdims=True), r.dirichlet(np.full(n, 0.5), k).T + 1e-3)
    m.emit /= m.emit.sum(0)
    lens = np.array([1000, 40, 700])
    flat = r.integers(0, n, lens.sum())
    whole = m.expect(flat, np.cumsum(lens) - lens, lens)
    parts = m.expect(flat, *_pieces(lens, np.ones(3, bool)))
    for a, b in zip(whole[:3], parts[:3]):
        assert np.allclose(a, b, rtol=1e-3, atol=1e-3) and np.isclose(a.sum(), b.sum())


def test_op9_counts(spark, sf):
    docs = {r.doc_id: tokens(r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 1 for i in docs}
    c = Counter(w for i, ws in docs.items() if not held[i] for w in ws)
    n, v = sum(c.values()), len(c)
    rows = op9_hmm(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        ws = docs[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[r.doc_id], len(ws), sum(w in c for w in ws), n)
        assert math.isclose(r.base_score, sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws), rel_tol=1e-9)
    out = [r for r in rows if r.held_out]
    assert sum(r.score for r in out) > sum(r.base_score for r in out)


def test_edges(spark):
    rows = [(1, None, "a"), (2, "", "b"), (None, "x y x", "c"), (3, "x " * 70_000, "d"), (3, "x y", "d")]
    df = spark.createDataFrame(rows, "doc_id long, text string, train string")
    got = score(df, F.col("doc_id").isNull() | (F.col("doc_id") != 1)).collect()
    assert sorted(r.n_tokens for r in got) == [1, 1, 3, 4, 70_001] and all(np.isfinite(r.score) for r in got)
    assert [r.held_out for r in got if r.doc_id == 1] == [True]
    assert score(df.limit(0), F.lit(True)).count() == 0
    assert all(r.n_known == 0 and np.isfinite(r.score) for r in score(df, F.lit(False)).collect())
